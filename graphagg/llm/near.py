"""Near-duplicate groups by multi-index hashing at a given similarity, without misses.

Operator 5 at a similarity instead of a distance: documents are near if their sets of shingles have a Jaccard similarity of at
least 0.8. SimHash fingerprints of the same shingles propose links by multi-index hashing (simhash.links), and the true
similarity of each proposed pair decides. That groups copies and close copies; a pair just above 0.8 differs in about ten bits of
64, which no small Hamming ball reaches. An exact way does the rest, for texts that the links left apart:

The shingles of a text, each once, are put in one order for all texts: those that are frequent in a sample come last, the
rest stand by a hash. Two sets that are similar enough share at least four fifths of the larger one, so they share a shingle
among the first n - ceil(4 n / 5) + 1 of each. Texts meet under those shingles, and whatever meets is decided by its true
similarity. The sample changes what meets in vain, never what is found.

What meets is first told apart by small bitmaps, in each of which a bit is the parity of the shingles that fall on it: bitmaps
differ in no more bits than sets differ in members. The texts under a shingle are compared with the least of them, at first under
the first shingles of their prefixes only, and then all with all where these links left them in different groups. Two texts that
share one of their first few shingles are compared under the least such one only, though they meet under many. Of all with all
each text's closest goes first: a crowd of near texts is one group after that, whose pairs are not looked at again.

Texts of equal sets are one node, so copies are compared once. Null and empty texts have the empty set and are one group.
Shingles are lower case; a text of fewer words is one shingle.
"""

from __future__ import annotations

from functools import partial

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from graphagg.algorithms.wcc import components
from graphagg.lineage import discard
from graphagg.llm.base import blocks, hot_join, lean, materialise, mix, small
from graphagg.llm.simhash import links as hashed_links
from graphagg.llm.simhash import shingle_hashes, voted

SHINGLE = 5
#: One text of so many is in the sample, how many of them make a shingle frequent, and how many shingles count as that at most.
SAMPLED, FREQUENT, MOST_FREQUENT = 8, 8, 500_000
#: Texts of one shingle that are compared in one piece.
BLOCK = 2048
#: Bits of the small bitmaps that lists of texts carry, whatever the texts' lengths.
FEW_BITS = 512
#: First shingles of a prefix that lists of texts carry, and what stands for those that a text lacks.
HEADS, NO_HEAD = 4, np.int64(2**63 - 1)


def shingle_sets(col: pa.Array, shingle: int = SHINGLE):
    """For each text its shingles' hashes, sorted, each once, and its fingerprint."""
    for _, _, data, offs in blocks(col):
        h, spans = shingle_hashes(data, offs, shingle)
        ends = np.cumsum(spans)
        for lo, hi, fp in zip((ends - spans).tolist(), ends.tolist(), voted(h, spans).view(np.int64).tolist(), strict=True):
            yield np.unique(h[lo:hi]), fp


def bitmap(tokens: np.ndarray, width: int = 0) -> bytes:
    """The parities of the tokens by their low bits, about a bit a token, 64 at least, or as many bits as told."""
    width = width or 1 << max(6, int(len(tokens)).bit_length())
    return np.packbits((np.bincount((tokens & np.uint64(width - 1)).astype(np.int64), minlength=width) & 1).astype(np.uint8), bitorder="little").tobytes()


def may_be_near(n: int, bits: bytes, ns: np.ndarray, maps: list[bytes]) -> np.ndarray:
    """Which of the sets (sizes, bitmaps) can have a similarity of 0.8 with the given one; equal sets never meet here."""
    near = (5 * np.minimum(ns, n) >= 4 * np.maximum(ns, n)) & (ns > 0) & (n > 0)
    widths = np.fromiter(map(len, maps), np.int64, len(maps))
    for width in np.unique(widths[near]).tolist():
        at = np.flatnonzero(near & (widths == width))
        rest = np.frombuffer(b"".join(maps[i] for i in at), np.uint64).reshape(len(at), -1)
        own, least = np.frombuffer(bits, np.uint64), min(width, len(bits)) // 8
        # the narrower width, as hashes fall on the folded bits
        rest, own = (np.bitwise_xor.reduce(x.reshape(x.shape[0], -1, least), axis=1) for x in (rest, own[None]))
        near[at] = 9 * np.bitwise_count(rest ^ own).sum(axis=1, dtype=np.int64) <= ns[at] + n
    return near


def _frequent(docs: DataFrame, text_col: str, shingle: int) -> np.ndarray:
    def run(batches):
        for batch in batches:
            for tokens, _ in shingle_sets(batch.column(0), shingle):
                yield pa.RecordBatch.from_arrays([pa.array(tokens.view(np.int64))], ["token"])

    chosen = docs.select(text_col).filter(F.pmod(F.xxhash64(text_col), F.lit(SAMPLED)) == 0)
    often = chosen.mapInArrow(lean(run), "token long").groupBy("token").agg(F.count(F.lit(1)).alias("n")).filter(F.col("n") >= FREQUENT)
    got = often.orderBy(F.desc("n"), "token").limit(MOST_FREQUENT).select("token").toArrow().column(0)
    return np.sort(np.asarray(got, np.int64).view(np.uint64))


def _described(rows: DataFrame, often: np.ndarray, shingle: int, seed: int) -> DataFrame:
    """rows (id, row, text) as (id, row, node, proof, n, fp, bits, few, heads, tokens): node is a hash of the text's set, proof another one;
    tokens are those under which the text meets others, heads the first of them. They and the bits are null where the task has had the node already."""
    shared = rows.sparkSession.sparkContext.broadcast(often)

    def whole(tokens: np.ndarray, k: int) -> int:
        return int(mix(mix(tokens, k).sum(dtype=np.uint64)[None] + np.uint64(len(tokens)), k).view(np.int64)[0])

    def run(batches):
        hot, seen = shared.value, set()
        for batch in batches:
            out = []
            for tokens, fp in shingle_sets(batch.column(2), shingle):
                n = len(tokens)
                node, proof = whole(tokens, seed), whole(tokens, seed + 1)
                if (node, proof) in seen:
                    out.append((node, proof, n, fp, None, None, None, None))
                    continue
                seen.add((node, proof))
                last = hot[np.minimum(np.searchsorted(hot, tokens), len(hot) - 1)] == tokens if len(hot) else np.zeros(n, bool)
                first = np.lexsort((mix(tokens, 3), last))[: n - (4 * n + 4) // 5 + 1] if n else []
                met = tokens[first].view(np.int64)
                heads = np.append(met[:HEADS], np.full(max(0, HEADS - len(met)), NO_HEAD)).tobytes()
                out.append((node, proof, n, fp, bitmap(tokens), bitmap(tokens, FEW_BITS), heads, met))
            cols = zip(*out, strict=True) if out else [[]] * 8
            types = (pa.int64(), pa.int64(), pa.int32(), pa.int64(), pa.binary(), pa.binary(), pa.binary(), pa.list_(pa.int64()))
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), *(pa.array(c, t) for c, t in zip(cols, types, strict=True))], ["id", "row", "node", "proof", "n", "fp", "bits", "few", "heads", "tokens"])

    return materialise(rows.mapInArrow(lean(run), f"id {rows.schema['id'].dataType.simpleString()}, row string, node long, proof long, n int, fp long, bits binary, few binary, heads binary, tokens array<long>"))


def _star(batches):
    """(a, b) of those rows (a, n_a, bits_a, b, n_b, bits_b) that can be near."""
    for batch in batches:
        a, na, x, b, nb, y = (c.to_pylist() for c in batch.columns)
        keep = [i for i in range(len(a)) if may_be_near(na[i], x[i], np.array(nb[i : i + 1]), y[i : i + 1])[0]]
        yield pa.RecordBatch.from_arrays([pa.array([v[i] for i in keep], pa.int64()) for v in (a, b)], ["a", "b"])


def _across(batches, closest: bool = False):
    """(a, b): of each token's list (side, node, n, few, heads, component) the pairs of side 0 and side 1, of different components,
    that their sizes and folded bitmaps allow. Pairs with heads in common are told under the least of these only: it is a token
    of both, so they meet in its list too. closest: of each on side 1 only the pair with the least different bitmap."""
    for batch in batches:
        found = []
        for token, got in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
            side, node, n, comp = (got.values.field(c).to_numpy(zero_copy_only=False) for c in ("side", "node", "n", "component"))
            maps = np.frombuffer(b"".join(got.values.field("few").to_pylist()), np.uint64).reshape(len(node), -1)
            heads = np.frombuffer(b"".join(got.values.field("heads").to_pylist()), np.int64).reshape(len(node), HEADS)
            left = np.flatnonzero(side == 0)
            for i in np.flatnonzero(side == 1).tolist():
                at = left[(comp[left] != comp[i]) & (5 * np.minimum(n[left], n[i]) >= 4 * np.maximum(n[left], n[i]))]
                differ = np.bitwise_count(maps[at] ^ maps[i]).sum(axis=1, dtype=np.int64)
                near = 9 * differ <= n[at] + n[i]
                at, differ = at[near], differ[near]
                least = np.where((heads[at][:, :, None] == heads[i]).any(axis=2), heads[at], NO_HEAD).min(axis=1)
                here = (least == token) | (least == NO_HEAD)
                at = at[here][[differ[here].argmin()]] if closest and here.any() else at[here]
                if len(at):
                    found.append(np.stack([np.minimum(node[at], node[i]), np.maximum(node[at], node[i])]))
        a, b = np.unique(np.concatenate(found, axis=1), axis=1) if found else np.zeros((2, 0), np.int64)
        yield pa.RecordBatch.from_arrays([pa.array(a), pa.array(b)], ["a", "b"])


def _blocks(members: DataFrame, size: int) -> DataFrame:
    """members (token, node, n, few, heads, component) as lists for _across, in which every two members of one token and different components
    meet: all members on side 0, those outside the token's largest component on side 1, `size` of each at most, about."""
    per = members.groupBy("token", "component").agg(F.count(F.lit(1)).alias("k"))
    tokens = per.groupBy("token").agg(F.sum("k").alias("k"), F.max(F.struct("k", "component")).alias("top"), F.count(F.lit(1)).alias("parts")).filter("parts > 1")
    tokens = materialise(tokens.select("token", "k", F.col("top.component").alias("main"), F.ceil(F.col("k") / size).alias("n_left"), F.ceil((F.col("k") - F.col("top.k")) / size).alias("n_right")))
    rows = hot_join(members, tokens, ["token"], "k", ["node"])
    own, every = lambda n: F.pmod(F.xxhash64("node"), n), lambda n: F.explode(F.sequence(F.lit(0).cast("long"), n - 1))
    sides = [rows.withColumn("i", own(F.col("n_left"))).withColumn("j", every(F.col("n_right"))).withColumn("side", F.lit(0))]
    sides.append(rows.filter("component <> main").withColumn("j", own(F.col("n_right"))).withColumn("i", every(F.col("n_left"))).withColumn("side", F.lit(1)))
    return sides[0].unionByName(sides[1]).groupBy("token", "i", "j").agg(F.collect_list(F.struct("side", "node", "n", "few", "heads", "component")).alias("x")).select("token", "x")


def _similar(batches):
    """Those rows (a, b, tokens of a, tokens of b) whose similarity is at least 0.8, as (src, dst)."""
    for batch in batches:
        keep = []
        for i, (x, y) in enumerate(zip(batch.column(2), batch.column(3), strict=True)):
            x, y = (np.frombuffer(v.as_buffer(), np.uint64) for v in (x, y))
            same = len(np.intersect1d(x, y, assume_unique=True))
            if 5 * same >= 4 * (len(x) + len(y) - same):
                keep.append(i)
        yield pa.RecordBatch.from_arrays([batch.column(k).take(pa.array(keep, pa.int64())) for k in (0, 1)], ["src", "dst"])


def groups(rows: DataFrame, shingle: int = SHINGLE, block: int = BLOCK) -> DataFrame:
    """Per row of rows (id, row, text): id, row, and component, a number of its group. row: a hash of the row, from which
    equal texts can be read again."""
    often = _frequent(rows, "text", shingle)
    for seed in range(4, 12, 2):
        described = _described(rows, often, shingle, seed)
        firsts = [F.min(c).alias(c) for c in ("n", "fp", "bits", "few", "heads", "row", "proof", "tokens")]
        nodes = materialise(described.filter("bits IS NOT NULL").groupBy("node").agg(*firsts, F.max("proof").alias("other")))
        if nodes.filter("proof <> other").isEmpty():
            break
    else:
        raise RuntimeError("different sets of shingles hash alike under all seeds")
    members = materialise(described.select("id", "row", "node"), old=described)

    def similar(pairs: DataFrame) -> DataFrame:
        """The links among pairs (a, b)."""
        pairs = materialise(pairs.distinct())
        if pairs.isEmpty():
            return pairs.toDF("src", "dst")
        ends = pairs.select(F.explode(F.array("a", "b")).alias("node")).distinct()
        wanted = small(nodes.join(ends, "node", "left_semi").select("node", F.col("row").alias("own")))

        def run(batches):
            for batch in batches:
                sets = [x.tobytes() for x, _ in shingle_sets(batch.column(1), shingle)]
                yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(sets, pa.binary())], ["node", "tokens"])

        texts = rows.select("row", "text").join(wanted, F.col("row") == F.col("own")).select("node", "text")
        sets = materialise(texts.mapInArrow(lean(run), "node long, tokens binary").dropDuplicates(["node"]), old=wanted)
        sides = [sets.select(F.col("node").alias(c), F.col("tokens").alias(f"tokens_{c}")) for c in "ab"]
        found = materialise(pairs.join(sides[0], "a").join(sides[1], "b").select("a", "b", "tokens_a", "tokens_b").mapInArrow(lean(_similar), "src long, dst long"), old=pairs)
        discard(sets)
        return found

    def merged(known: DataFrame, links: DataFrame) -> DataFrame:
        """known (node, component) after links among its nodes."""
        if links.isEmpty():
            return known
        named = [known.select(F.col("node").alias(c), F.col("component").alias(f"c_{c}")) for c in ("src", "dst")]
        parts = components(links.join(named[0], "src").join(named[1], "dst").select(F.col("c_src").alias("src"), F.col("c_dst").alias("dst")))
        parts = parts.select(F.col("node").alias("part"), F.col("component").alias("whole"))
        return materialise(known.join(parts, F.col("component") == F.col("part"), "left").select("node", F.coalesce("whole", "component").alias("component")), old=known)

    def apart(known: DataFrame, cut: Column) -> tuple[DataFrame, DataFrame]:
        """(token, node, component) of those of the nodes' tokens that are in different components, and those tokens: (token, lo, k)."""
        entries = nodes.select("node", cut.alias("tokens")).join(known, "node").select(F.explode("tokens").alias("token"), "node", "component")
        spans = entries.groupBy("token").agg(F.min("component").alias("x"), F.max("component").alias("y"), F.min("node").alias("lo"), F.count(F.lit(1)).alias("k"))
        return entries, materialise(spans.filter("x < y").select("token", "lo", "k"))

    def may_match(pairs: DataFrame, old: DataFrame | None = None) -> DataFrame:
        """Those of the pairs (a, b) that their sizes and bitmaps allow."""
        sizes = [nodes.select(F.col("node").alias(c), F.col("n").alias(f"n_{c}")) for c in "ab"]
        fit = pairs.distinct().join(sizes[0], "a").join(sizes[1], "b").filter("5 * least(n_a, n_b) >= 4 * greatest(n_a, n_b) AND n_a > 0")
        maps = [nodes.select(F.col("node").alias(c), F.col("bits").alias(f"bits_{c}")) for c in "ab"]
        both = fit.join(maps[0], "a").join(maps[1], "b").select("a", "n_a", "bits_a", "b", "n_b", "bits_b")
        return materialise(both.mapInArrow(lean(_star), "a long, b long"), old=old)

    # multi-index hashing over the fingerprints: one node stands for those of equal ones
    prints = materialise(nodes.groupBy("fp").agg(F.min("node").alias("lead"), F.count(F.lit(1)).alias("k")))
    equal = hot_join(nodes.select("fp", "node"), prints, ["fp"], "k", ["node"]).filter("node <> lead").select("lead", "node")
    leads = [prints.select(F.col("fp").alias(c), F.col("lead").alias(f"{c}_lead")) for c in ("src", "dst")]
    balls = hashed_links(prints.select("fp")).join(leads[0], "src").join(leads[1], "dst").select("src_lead", "dst_lead")
    links = similar(equal.union(balls).toDF("x", "y").select(F.least("x", "y").alias("a"), F.greatest("x", "y").alias("b")))
    known = merged(materialise(nodes.select("node", F.col("node").alias("component"))), links)
    # the exact way: nodes that are apart meet the least node under the first shingle of their prefixes, then the
    # first few: most near ones share their first, so that few are left for the rest
    for cut in (F.slice("tokens", 1, 1), F.slice("tokens", 1, 4)):
        entries, spans = apart(known, cut)
        star = hot_join(entries, spans, ["token"], "k", ["node"]).select(F.col("lo").alias("centre"), "node", "component")
        other = known.withColumnsRenamed({"node": "centre", "component": "other"})
        star = star.distinct().join(other, "centre").filter("component <> other").select(F.least("centre", "node").alias("a"), F.greatest("centre", "node").alias("b"))
        met = may_match(star, old=spans)
        known = merged(known, similar(met))
    # what is still apart under any shingle of the prefixes: each one's closest, then all with all that this leaves apart
    for told in (partial(_across, closest=True), _across):
        entries, spans = apart(known, F.col("tokens"))
        left = entries.join(spans.select("token"), "token", "left_semi").join(nodes.select("node", "n", "few", "heads"), "node")
        left = materialise(left, old=spans)
        met = may_match(_blocks(left, block).mapInArrow(lean(told), "a long, b long"), old=left)
        known = merged(known, similar(met))
    return members.join(known, "node").select("id", "row", "component")


def one_of_each(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", shingle: int = SHINGLE) -> DataFrame:
    """Of each group the row with the smallest id, all columns: null ids come last, and rows of equal ids in the order of a hash
    of all their columns."""
    row = F.concat_ws(":", F.xxhash64(*docs.columns), F.xxhash64(F.lit(1), *docs.columns))
    rows = docs.select(F.col(id_col).alias("id"), row.alias("row"), F.col(text_col).alias("text"))
    best = groups(rows, shingle).groupBy("component").agg(F.min(F.struct(F.col("id").isNull().alias("none"), "id", "row")).alias("best"))
    kept = materialise(best.select(F.col("best.row").alias("own")))
    hidden = docs.select(row.alias("own"), *(F.col(c).alias(f"c{i}") for i, c in enumerate(docs.columns)))
    return hidden.join(kept, "own", "left_semi").dropDuplicates(["own"]).select(*(F.col(f"c{i}").alias(c) for i, c in enumerate(docs.columns)))
