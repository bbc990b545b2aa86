"""BPE encoding by tree concatenation, and decoding, with the files of the tokenizers library.

White space separates the words of such a tokenizer: no normalizer, special token or split of these files reaches
across it, so a text's ids are those of its words in order, and each worker keeps the ids of words it has met. Inside a
word nothing is separate. A long piece that the pre-tokenizer leaves whole is halved down to leaves, the leaves are
encoded at once, and neighbours are joined upwards: a window of tokens around the join, 1, 2, 4 ... to either side, is
encoded anew until its outermost tokens are the ones that stood there. By induction over merges, a BPE sequence is right
if and only if every two neighbours in it are, so the join is then exact; at worst the window grows to the whole.

A piece of over `deal` characters is no task's own: its parts of that length are dealt out as rows, encoded in parallel (each by
leaves, as above), and neighbours are joined level by level, in as many tasks as there are pairs.

Null is the empty text: no ids, and decoded to the empty string.
"""

from __future__ import annotations

import functools
import hashlib
import itertools
import json
import os
import re

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import ArrayType, IntegerType, LongType, StringType, StructField, StructType

from graphagg.llm.base import binary, lean, materialise

LEAF, DEAL = 256, 1 << 20
#: Words that a worker remembers in each of two generations; those of the older one that aren't met again are forgotten.
REMEMBERED = 125_000
#: Letters below are composed and lower-cased alike everywhere (Latin, with its extensions A and B).
LATIN = "\u0250"
#: How byte-level BPE writes bytes: visible ones as they are, the others from U+0100 on.
_VISIBLE = [*range(33, 127), *range(161, 173), *range(174, 256)]
BYTE_LETTERS = {b: 256 + k for k, b in enumerate(sorted(set(range(256)) - set(_VISIBLE)))}
#: ASCII marks that, at the end of a word, are one piece of their own (an apostrophe may begin a contraction).
MARKS = bytes(b for b in range(33, 127) if not chr(b).isalnum() and chr(b) != "'")
#: A comma or full stop at a word's end, after something that isn't a (Latin) letter or digit: it may belong to a longer run.
RUN = re.compile(rb"(?:[\x00-\x08\x0E-\x1F\x21-\x2F\x3A-\x40\x5B-\x60\x7B-\x7F]|(?<![\xC3-\xC9])[\x80-\xBF]|\xC3[\x97\xB7]|\xC4\xB0)[.,](?=\s)")
_ENCODERS: dict = {}


def split_words(text: bytes) -> list[bytes]:
    """Words in ASCII lower case, and commas and full stops after words as words of their own, where that changes no piece."""
    if b"<|" not in text:  # else capitals may keep a special token's string from being one
        text = text.lower()
    if not RUN.search(text):
        text = text.replace(b", ", b" , ").replace(b". ", b" . ").replace(b".\n", b" . ")
    return text.split()


def encoder(path: str, leaf: int = LEAF) -> "Encoder":
    if (path, leaf) not in _ENCODERS:
        _ENCODERS[path, leaf] = Encoder(path, leaf)
    return _ENCODERS[path, leaf]


class Encoder:
    def __init__(self, path: str, leaf: int = LEAF):
        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        from tokenizers import Tokenizer

        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        model = spec["model"]
        if model["type"] != "BPE" or model.get("dropout") or model.get("continuing_subword_prefix") or spec.get("post_processor") or spec.get("decoder"):
            raise ValueError("a plain BPE file is needed: no dropout, subword prefix, post-processor or decoder")
        spec |= {"truncation": None, "padding": None}
        self.leaf, self.whole = leaf, Tokenizer.from_str(json.dumps(spec))
        bare = {"version": "1.0", "truncation": None, "padding": None, "added_tokens": [], "normalizer": None, "pre_tokenizer": None, "post_processor": None, "decoder": None}
        self.last = Tokenizer.from_str(json.dumps(bare | {"model": model}))
        self.model = self.last.model
        self._inner = lambda: Tokenizer.from_str(json.dumps(bare | {"model": json.loads(self.last.to_str())["model"] | {"end_of_word_suffix": None}}))
        self.suffix = model.get("end_of_word_suffix") or ""
        self.special = {t["content"]: t["id"] for t in spec["added_tokens"]}
        self.cut = re.compile("(" + "|".join(map(re.escape, sorted(self.special, key=len, reverse=True))) + ")") if self.special else None
        self.text = {i: t for t, i in self.whole.get_vocab(with_added_tokens=True).items()}
        # words of Latin letters are pieces of their own that need no normalizer but lower case, and so are marks after them
        probe = "AbZÀÿŁ,."
        self.simple = self.whole.pre_tokenizer.pre_tokenize_str(probe)[1:] == [(",.", (6, 8))] and self.whole.normalizer.normalize_str(probe) == probe.lower()

    @functools.cached_property
    def inner(self):
        """For pieces that go on: no suffix at their end."""
        return self._inner()

    def word(self, word: str) -> list[int]:
        """The ids of a text without white space."""
        if len(word) <= self.leaf:
            if self.simple and word.isalpha() and max(word) < LATIN and (low := word.lower()).isalpha():
                return [t.id for t in self.model.tokenize(low if low.isascii() else low.encode().decode("latin-1").translate(BYTE_LETTERS))]
            return self.whole.encode(word, add_special_tokens=False).ids
        out: list[int] = []
        for one, piece in self.pieces(word):
            out += [one] if piece is None else self.tree(piece)
        return out

    def pieces(self, word: str):
        """The parts of a word that are encoded apart, as (id, None) for special tokens or (None, piece)."""
        for part in self.cut.split(word) if self.cut else [word]:
            if part in self.special:
                yield self.special[part], None
            elif part:
                for piece, _ in self.whole.pre_tokenizer.pre_tokenize_str(self.whole.normalizer.normalize_str(part)):
                    yield None, piece

    def with_given(self, word: str, given: dict[int, list[int]]) -> list[int]:
        """The ids of a word, some of whose pieces (by their numbers) are encoded already."""
        out: list[int] = []
        for p, (one, piece) in enumerate(self.pieces(word)):
            out += [one] if piece is None else given[p] if p in given else self.tree(piece)
        return out

    def tree(self, piece: str, ends: bool = True) -> list[int]:
        """The ids of one piece, of which only the end takes the end-of-word suffix; ends=False: of a part that goes on."""
        cuts = [piece[i : i + self.leaf] for i in range(0, len(piece), self.leaf)]
        parts = [e.ids for e in self.inner.encode_batch(cuts[:-1], add_special_tokens=False)]
        parts.append((self.last if ends else self.inner).encode(cuts[-1], add_special_tokens=False).ids)
        while len(parts) > 1:
            odd = [parts.pop()] if len(parts) % 2 else []
            at_end = ends and not odd
            parts = [self.join(a, b, at_end and i == len(parts) // 2 - 1) for i, (a, b) in enumerate(zip(parts[::2], parts[1::2], strict=True))] + odd
        return parts[0]

    def join(self, left: list[int], right: list[int], ends: bool) -> list[int]:
        reach = 1
        while True:
            a, b = left[-reach:], right[:reach]
            at_end = ends and len(b) == len(right)
            text = "".join(self.text[i] for i in a + b)
            new = (self.last if at_end else self.inner).encode(text.removesuffix(self.suffix) if at_end and self.suffix else text, add_special_tokens=False).ids
            whole_left, whole_right = len(a) == len(left), len(b) == len(right)
            if (whole_left or new[0] == a[0]) and (whole_right or new[-1] == b[-1]):
                return left[: len(left) - len(a)] + new + right[len(b) :]
            reach *= 2


class Remembered(dict):
    """Words (bytes) to what render makes of their ids."""

    def __init__(self, enc: Encoder, render, add):
        """add makes of two words' values the value of one after the other."""
        self.enc, self.render, self.add, self.older = enc, render, add, {}
        self.split = split_words if enc.simple else bytes.split

    def __missing__(self, word: bytes):
        if len(self) >= REMEMBERED:
            self.older = dict(self)
            self.clear()
        if (out := self.older.get(word)) is not None:
            self[word] = out
            return out
        core = word.rstrip(MARKS) if self.enc.simple else word
        if core and len(core) < len(word) <= self.enc.leaf and (text := core.decode("utf-8")).isalpha() and max(text) < LATIN and text.lower().isalpha():
            again = core in self
            out = self.add(self[core], self[word[len(core) :]])
        else:
            again = len(word) <= 64
            out = self.render(self.enc.word(word.decode("utf-8")))
        if again:
            self[word] = out
        return out


def remembered(path: str, render, add, leaf: int = LEAF) -> Remembered:
    enc = encoder(path, leaf)
    if (at := ("words", path, leaf, render.__qualname__)) not in _ENCODERS:
        _ENCODERS[at] = Remembered(enc, (lambda ids: render(enc, ids)), add)
    return _ENCODERS[at]


def _listed(enc: Encoder, ids: list[int]) -> tuple[int, bytes, bytes]:
    return len(ids), " ".join(map(str, ids)).encode(), " ".join([enc.text[i] for i in ids]).encode()


def _after(a: tuple[int, bytes, bytes], b: tuple[int, bytes, bytes]) -> tuple[int, bytes, bytes]:
    return (a[0] + b[0], a[1] + b" " + b[1], a[2] + b" " + b[2]) if a[0] and b[0] else a if a[0] else b


def dealt_pieces(texts: DataFrame, tokenizer: str, leaf: int = LEAF, deal: int = DEAL) -> DataFrame:
    """(key, given): of each of the texts (key, text) its long pieces, as (number of the word, number of the piece, ids)."""

    def cut(batches):
        enc = encoder(tokenizer, leaf)
        split = split_words if enc.simple else bytes.split
        for batch in batches:
            rows = []
            for key, value in zip(batch.column(0).to_pylist(), binary(batch.column(1)), strict=True):
                for w, word in enumerate(split(value.as_py())):
                    if len(word) > deal and len(text := word.decode()) > deal:
                        long = [(p, piece) for p, (_, piece) in enumerate(enc.pieces(text)) if piece is not None and len(piece) > deal]
                        rows += [(key, w, p, i, i + deal >= len(piece), piece[i : i + deal]) for p, piece in long for i in range(0, len(piece), deal)]
            cols = list(zip(*rows, strict=True)) or [[]] * 6
            types = (pa.string(), pa.int32(), pa.int32(), pa.int64(), pa.bool_(), pa.string())
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, types, strict=True)], ["key", "w", "p", "i", "ends", "text"])

    def leaves(batches):
        enc = encoder(tokenizer, leaf)
        for batch in batches:
            ids = [enc.tree(text, ends) for ends, text in zip(batch.column(4).to_pylist(), batch.column(5).to_pylist(), strict=True)]
            yield pa.RecordBatch.from_arrays([*batch.columns[:5], pa.array(ids, pa.list_(pa.int32()))], ["key", "w", "p", "i", "ends", "ids"])

    def joined(table: pa.Table) -> pa.Table:
        rows = sorted(table.to_pylist(), key=lambda r: r["i"])
        first, last = rows[0], rows[-1]
        ids = encoder(tokenizer, leaf).join(first["ids"], last["ids"], last["ends"]) if len(rows) == 2 else first["ids"]
        return pa.Table.from_pylist([first | {"i": first["i"] // 2, "ends": last["ends"], "ids": ids}], schema=table.schema)

    fields = "key string, w int, p int, i long, ends boolean"
    parts = materialise(texts.select("key", "text").mapInArrow(lean(cut), f"{fields}, text string").withColumn("i", F.floor(F.col("i") / deal)))
    rows = materialise(parts.repartition("key", "w", "p", "i").mapInArrow(lean(leaves), f"{fields}, ids array<int>"), old=parts)
    while rows.filter("i > 0").limit(1).count():
        rows = materialise(rows.groupBy("key", "w", "p", F.floor(F.col("i") / 2).alias("__pair")).applyInArrow(joined, f"{fields}, ids array<int>"), old=rows)
    return rows.groupBy("key").agg(F.collect_list(F.struct("w", "p", "ids")).alias("given"))


def encode_texts(docs: DataFrame, tokenizer: str, id_col: str = "doc_id", text_col: str = "text", leaf: int = LEAF, ids: bool = True, deal: int = DEAL) -> DataFrame:
    """Per row: id_col, n_tokens, ids_sha256, decoded_sha256 and, if ids, the ids and the decoded text themselves."""
    kept = docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text"))
    fields = [StructField(id_col, kept.schema["id"].dataType), StructField("n_tokens", LongType()), StructField("ids_sha256", StringType()), StructField("decoded_sha256", StringType())]
    if ids:
        fields += [StructField("ids", ArrayType(IntegerType())), StructField("decoded", StringType())]

    def run(batches):
        known = remembered(tokenizer, _listed, _after, leaf)
        get, words_of = known.__getitem__, known.split
        sha = lambda b: hashlib.sha256(b).hexdigest()
        for batch in batches:
            n, a, b, all_ids, texts = [], [], [], [], []
            given_of = batch.column(2).to_pylist() if batch.num_columns > 2 else itertools.repeat(None)
            for value, given in zip(binary(batch.column(1)), given_of):
                words = words_of(value.as_py())
                if given:
                    by_word: dict[int, dict] = {}
                    for g in given:
                        by_word.setdefault(g["w"], {})[g["p"]] = g["ids"]
                    got = [_listed(known.enc, known.enc.with_given(x.decode(), by_word[w])) if w in by_word else get(x) for w, x in enumerate(words)]
                else:
                    got = map(get, words)
                got = [x for x in got if x[0]]
                n.append(sum([x[0] for x in got]))
                listed, decoded = b" ".join([x[1] for x in got]), b" ".join([x[2] for x in got])
                a.append(sha(listed))
                b.append(sha(decoded))
                if ids:
                    all_ids.append(list(map(int, listed.split())))
                    texts.append(decoded.decode())
            cols = [batch.column(0), pa.array(n, pa.int64()), pa.array(a, pa.string()), pa.array(b, pa.string())]
            if ids:
                cols += [pa.array(all_ids, pa.list_(pa.int32())), pa.array(texts, pa.string())]
            yield pa.RecordBatch.from_arrays(cols, [f.name for f in fields])

    schema = StructType(fields)
    long = F.coalesce(F.octet_length("text"), F.lit(0)) > deal
    if kept.filter(long).isEmpty():
        return kept.mapInArrow(lean(run), schema)
    big = kept.filter(long).withColumn("key", F.sha2("text", 256))
    given = dealt_pieces(big.groupBy("key").agg(F.first("text").alias("text")), tokenizer, leaf, deal)
    rest = kept.filter(~long).mapInArrow(lean(run), schema)
    return rest.union(big.join(given, "key", "left").select("id", "text", "given").mapInArrow(lean(run), schema))
