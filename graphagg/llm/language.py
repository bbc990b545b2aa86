"""Language identification with language-bitmask n-gram filters.

One Bloom filter per language, stored bit-sliced: slot i holds a word whose bit l is bit i of language l's filter, so
that the AND of an n-gram's few slots names all languages that contain it at once. A text's n-grams are looked up, the
bits are counted per language, and each count is corrected for the false positives that the fill of that language's
filter lets expect. The language with the largest corrected count is the text's; ties go to the first by name.

N-grams are 4 bytes of the lower-cased text, where every ASCII character that isn't a letter is a space and each text
has a space at either end. A language's filter has its `grams` most frequent n-grams among those that are at least
`share` as frequent in it as in the language that has them most.

The filters are fitted on a sample whose bound is the parameter `sample`: as many labelled documents per language at
most, in expectation, chosen by a hash of the id and the text. Predictions read whole texts and nothing but the text.

Null text, and text without a letter: `und`, score 0. Without any labelled document everything is `und`.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from graphagg.llm.base import blocks, lean, mix

#: Languages, and n-grams of all filters together, that come to the driver at most.
MOST_LANGUAGES, MOST_GRAMS = 4096, 4_000_000
SAMPLE, GRAMS, SHARE, HASHES, SLOTS_PER_GRAM = 3000, 20_000, 0.2, 3, 12
_PLAIN = np.arange(256, dtype=np.uint8)
_PLAIN[:128] = 0x20
_PLAIN[97:123] = np.arange(97, 123)


def grams(data: np.ndarray, offs: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The 4-byte n-grams of a block as numbers, and how many each text has."""
    n = np.diff(offs)
    line = np.full(len(data) + 2 * len(n), 0x20, np.uint8)
    line[np.arange(len(data)) + np.repeat(2 * np.arange(len(n)) + 1, n)] = _PLAIN[data]
    if len(line) < 4:
        return np.zeros(0, np.uint32), np.zeros(len(n), np.int64)
    at = np.ndarray((len(line) - 3,), "<u4", line, strides=(1,))
    have = np.maximum(n - 1, 0)
    begin = offs[:-1] + 2 * np.arange(len(n))
    ends = np.cumsum(have)
    return at[np.arange(ends[-1]) + np.repeat(begin - (ends - have), have)], have


def _lower(col: pa.Array) -> pa.Array:
    return pc.utf8_lower(pc.fill_null(col.cast(pa.large_string()), ""))


class Filters:
    """Bit-sliced filters; languages in order of their names, 64 to a word."""

    def __init__(self, profiles: dict[str, list[int]], hashes: int = HASHES, slots_per_gram: int = SLOTS_PER_GRAM):
        self.languages, self.hashes = sorted(profiles), hashes
        most = max(map(len, profiles.values()), default=1)
        self.slots = 1 << max(6, (slots_per_gram * most - 1).bit_length())
        self.planes = [np.zeros(self.slots, np.uint64) for _ in range(-(-len(self.languages) // 64))]
        self.wrong = []
        for k, name in enumerate(self.languages):
            plane, bit = self.planes[k // 64], np.uint64(1 << k % 64)
            for at in self.places(np.array(profiles[name], np.uint32)):
                plane[at] |= bit
            self.wrong.append(float(np.mean(plane & bit != 0)) ** hashes)

    def places(self, found: np.ndarray) -> list[np.ndarray]:
        h = mix(found.astype(np.uint64))
        return [(h >> np.uint64(20 * k)) & np.uint64(self.slots - 1) for k in range(self.hashes)]

    def counts(self, found: np.ndarray, have: np.ndarray) -> np.ndarray:
        """Corrected counts, a row for each text."""
        places, ends = self.places(found), np.cumsum(have)
        out = np.zeros((len(have), len(self.languages)))
        for p, plane in enumerate(self.planes):
            mask = plane[places[0]]
            for at in places[1:]:
                mask &= plane[at]
            for k in range(64 * p, min(64 * p + 64, len(self.languages))):
                total = np.zeros(len(found) + 1, np.int64)
                np.cumsum((mask >> np.uint64(k % 64)) & np.uint64(1), out=total[1:])
                out[:, k] = total[ends] - total[ends - have]
        wrong = np.array(self.wrong)
        return np.maximum((out - have[:, None] * wrong) / (1 - np.minimum(wrong, 0.999)), 0)


def fit(labelled: DataFrame, text_col: str = "text", lang_col: str = "lang", key_cols: tuple[str, ...] = ("doc_id", "text"), sample: int = SAMPLE, n_grams: int = GRAMS, share: float = SHARE) -> Filters:
    """Filters from the rows whose language and text are given; `sample` bounds the rows per language."""
    known = labelled.filter(F.col(lang_col).isNotNull() & F.col(text_col).isNotNull())
    sizes = known.groupBy(lang_col).count().limit(MOST_LANGUAGES + 1).collect()
    if len(sizes) > MOST_LANGUAGES:
        raise ValueError(f"more than {MOST_LANGUAGES} languages")
    if not sizes:
        return Filters({})
    n_grams = min(n_grams, MOST_GRAMS // len(sizes))
    limits = F.create_map(*(F.lit(x) for r in sizes for x in (r[0], sample * (1 << 20) // r[1])))
    part = known.select(F.col(lang_col).alias("__lang"), F.col(text_col).alias("__text"), F.pmod(F.xxhash64(*key_cols), F.lit(1 << 20)).alias("__at"))
    part = part.filter(F.col("__at") < limits[F.col("__lang")]).select("__lang", "__text")

    def counted(batches):
        for batch in batches:
            langs = batch.column(0).to_pylist()
            for lo, _, data, offs in blocks(_lower(batch.column(1))):
                found, have = grams(data, offs)
                names = sorted(set(langs[lo : lo + len(have)]))
                number = {x: i for i, x in enumerate(names)}
                own = np.repeat(np.array([number[x] for x in langs[lo : lo + len(have)]], np.uint64), have)
                both, n = np.unique((own << np.uint64(32)) | found, return_counts=True)
                yield pa.RecordBatch.from_arrays([pa.array([names[i] for i in (both >> np.uint64(32)).tolist()], pa.string()), pa.array((both & np.uint64(2**32 - 1)).astype(np.int64)), pa.array(n)], ["lang", "gram", "n"])

    counts = part.mapInArrow(lean(counted), "lang string, gram long, n long").groupBy("lang", "gram").agg(F.sum("n").alias("n"))
    rate = F.col("n") / F.sum("n").over(Window.partitionBy("lang"))
    rates = counts.withColumn("rate", rate).withColumn("most", F.max("rate").over(Window.partitionBy("gram"))).filter(F.col("rate") >= share * F.col("most"))
    top = rates.withColumn("k", F.row_number().over(Window.partitionBy("lang").orderBy(F.desc("n"), "gram"))).filter(F.col("k") <= n_grams)
    profiles: dict[str, list[int]] = {}
    for r in top.select("lang", "gram").collect():  # MOST_GRAMS rows at most
        profiles.setdefault(r[0], []).append(r[1])
    return Filters(profiles)


def predict(docs: DataFrame, filters: Filters, text_col: str = "text") -> DataFrame:
    """docs' columns (but the text) with lang_pred and score, the language's share of all corrected counts."""
    rest = [c for c in docs.columns if c != text_col]
    given = docs.select(*rest, F.coalesce(F.col(text_col).rlike(r"\p{L}"), F.lit(False)).alias("__letters"), F.col(text_col).alias("__text"))
    names = np.array([*filters.languages, "und"], object)

    def run(batches):
        for batch in batches:
            letters = batch.column(len(rest)).to_numpy(zero_copy_only=False).astype(bool)
            best, score = [np.zeros(0, np.int64)], [np.zeros(0)]
            for _, _, data, offs in blocks(_lower(batch.column(len(rest) + 1))):
                got = filters.counts(*grams(data, offs))
                total = got.sum(axis=1)
                best.append(got.argmax(axis=1) if got.shape[1] else np.zeros(len(got), np.int64))
                score.append((got.max(axis=1) if got.shape[1] else total) / np.maximum(total, 1e-12))
            at = np.where(letters, np.concatenate(best), len(names) - 1)
            yield pa.RecordBatch.from_arrays([*batch.columns[: len(rest)], pa.array(names[at], pa.string()), pa.array(np.where(letters, np.concatenate(score), 0.0))], [*rest, "lang_pred", "score"])

    schema = "".join(f"`{c}` {docs.schema[c].dataType.simpleString()}, " for c in rest)
    return given.mapInArrow(lean(run), schema + "lang_pred string, score double")


def held_out(id_col: str = "doc_id", fold: int = 2, folds: int = 4) -> Column:
    """Whether a row is kept from the fit: by the CRC-32 of its id as text. A null id isn't held out."""
    return F.coalesce(F.pmod(F.crc32(F.col(id_col).cast("string").cast("binary")), F.lit(folds)) == fold, F.lit(False))
