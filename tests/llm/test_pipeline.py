"""The pipeline: each stage against a plain version of its rule, on the given documents and on awkward rows."""

import collections
import math
import random
import re

import pytest
from pyspark.sql import Row

import corpus_pipeline
from graphagg.llm import quality, secrets
from tests.llm.test_near import groups_of, near_copies
from tests.llm.test_operators import SCHEMA, SF, WORD, awkward


@pytest.fixture(scope="module")
def stages(spark):
    """The outputs of all stages over the given documents."""
    df, out = spark.read.parquet(f"{SF}/documents.parquet").cache(), []
    out.append(df)
    for _, f in corpus_pipeline.STAGES:
        df = f(spark, df, SF).cache()
        out.append(df)
    return out


def test_columns(stages):
    for df in stages[1:-1]:
        assert df.columns == stages[0].columns and df.dtypes == stages[0].dtypes


def test_quality_keeps_clean(stages):
    judged = {r.doc_id: r for r in quality.judge(stages[0]).collect()}
    assert {r.doc_id for r in stages[1].collect()} == {i for i, r in judged.items() if r.kept}
    assert all(r.kept for r in judged.values() if not (r.base_failed or r.soft_failed))


def test_packs_everything(stages):
    packed = stages[-1].collect()
    assert {r.doc_id for r in packed} == {r.doc_id for r in stages[-2].collect()}
    fill = collections.Counter()
    for r in packed:
        fill[r.sequence_id] += r.length
    assert max(fill.values()) <= 4096


def plain_quality(rows):
    """Rows that the host rules keep, from the definitions in quality.py."""
    facts = []
    for r in rows:
        t, w = r.text or "", WORD.findall(r.text or "")
        at = collections.defaultdict(list)
        for k in range(len(w) - 2):
            at[tuple(w[k : k + 3])].append(k)
        repeat = len({k + j for ks in at.values() if len(ks) > 1 for k in ks for j in range(3)})
        ls = [x for x in t.split("\n") if WORD.search(x)]
        symbols, dups, chars, n = sum(c in "#*$%&|<>" for c in t), len(ls) - len(set(ls)), sum(map(len, w)), len(w)
        base = n < 50 or 100 * repeat > 50 * n
        soft = n == 0 or symbols > 0.1 * n or dups > 0.3 * len(ls) or not 2 <= chars / n <= 12
        excess = max(symbols / (0.1 * n), dups / (0.3 * max(len(ls), 1)), 2 * n / chars, chars / n / 12) if n else None
        facts.append((base, soft, excess))
    n, failed = collections.Counter(), collections.Counter()
    for r, (base, soft, _) in zip(rows, facts):
        n[r.source] += 1
        failed[r.source] += base or soft
    total = sum(n.values())
    if not total:
        return []
    m = sum(failed.values()) / total
    chance = m * (1 - m)
    weight = 1000.0
    if len(n) > 1:
        spread = (sum(n[h] * (failed[h] / n[h] - m) ** 2 for h in n) - chance * (len(n) - 1)) / (total - sum(x * x for x in n.values()) / total)
        weight = max(1.0, min(1000.0, chance / spread - 1)) if spread > 0 else 1000.0
    rate = {h: (failed[h] + m * weight) / (n[h] + weight) for h in n}
    most = {h: 0 if r > 0.3 else 2 * m / r if r > 0 else None for h, r in rate.items()}
    return [r for r, (base, soft, excess) in zip(rows, facts) if not base and not (soft and excess > most[r.source])]


def plain_lines(rows):
    """Texts without their sites' boilerplate, from the definition in lines.py."""
    texts = collections.defaultdict(set)
    for r in rows:
        texts[r.source].add(r.text)
    drop = {}
    for host, own in texts.items():
        pages = collections.Counter(x for t in own for x in {y.strip(" ") for y in (t or "").split("\n")} if x)
        common = {x: k for x, k in pages.items() if k >= 0.01 * len(own)}
        n, every = len(common), sum(common.values())
        for x, k in common.items():
            excess = max((every - k) / max(n - 1, 1) - 0.01 * len(own), 1.0)
            if k >= 10 and (k > 0.2 * len(own) or n > 1 and (n - 1) * math.exp((0.01 * len(own) - k) / excess) < 0.05):
                drop.setdefault(host, set()).add(x)
    out = []
    for r in rows:
        kept = None if r.text is None else "\n".join(x for x in r.text.split("\n") if not x.strip(" ") or x.strip(" ") not in drop.get(r.source, ()))
        out.append(Row(**(r.asDict() | {"text": kept})))
    return out


def plain_near(rows):
    """One row of each group of similarity 0.8: the smallest id, null ids last."""
    kept = []
    for group in groups_of([r.text for r in rows]):
        ids = [rows[k].doc_id for k in group if rows[k].doc_id is not None]
        at = [k for k in group if rows[k].doc_id == min(ids, default=None)]
        kept.append([rows[k] for k in at])
    return kept


def plain_masked(text):
    spans = []
    for rank, rule in enumerate(secrets.RULES):
        spans += [(m.start(), rank, m.end(), rule.kind) for m in re.finditer(rule.pattern, text) if len(m[rule.group]) >= rule.least]
    at, out = 0, []
    for begin, _, end, kind in sorted(spans):
        if begin >= at:
            out += [text[at:begin], f"<{kind}>"]
            at = end
    return "".join([*out, text[at:]]), spans


@pytest.mark.parametrize("which", [0, 1])
def test_stages_against_plain_rules(spark, stages, which):
    names = ["doc_id", "text", "source"]
    if which:
        rnd = random.Random(4)
        body = [(i, t, None, rnd.choice(["s1", "s2", None]), 0, "k", 1) for i, t in enumerate(near_copies()[:80])]
        body += [(500 + i, f"menu\nhome {i % 3}\n{body[i][1]}", None, "s1", 0, "k", 1) for i in range(30)]
        body += [(None, body[3][1] + " ghp_" + "a1B2" * 90, None, "s1", 0, "k", 1), body[7]]
        frame = spark.createDataFrame(body + awkward(), SCHEMA)
        outs = [frame]
        for _, f in corpus_pipeline.STAGES:
            outs.append(f(spark, outs[-1], SF).cache())
    else:
        outs = stages
    count = lambda rows: collections.Counter(tuple(r[c] for c in names) for r in rows)
    rows = [x.collect() for x in outs[:5]]
    assert count(rows[1]) == count(plain_quality(rows[0]))
    assert count(rows[2]) == count(plain_lines(rows[1]))
    left = [tuple(r[c] for c in names) for r in rows[3]]
    groups = plain_near(rows[2])
    assert len(left) == len(groups)
    for choices in groups:  # rows of one id are alike to the rule
        assert sum(x in left for x in {tuple(r[c] for c in names) for r in choices}) == 1
    assert count(rows[4]) == count(Row(**(r.asDict() | {"text": None if r.text is None else plain_masked(r.text)[0]})) for r in rows[3])


def test_spans_of_all_kinds(spark):
    key = "-----BEGIN RSA PRIVATE KEY-----\nProc-Type: 4,ENCRYPTED\n\n" + "aB3/+=\n" * 40 + "-----END RSA PRIVATE KEY-----"
    texts = [
        "ghp_" + "a1B2" * 100, "gho_short", "xoxb-" + "12345-abcde" * 60, "AIza" + "x" * 35, "AIza" + "x" * 34, "AIza" + "y-_" * 30, key, key[:300], "-----BEGIN " + "A " * 90 + "PRIVATE KEY-----",
        "https://me:" + "p" * 300 + "@host/x and ftp://a:b@c", "http://a/b:c@d ://u:p@", "x1.y+z-w://u:p@ HTTP://User:Word@h", "eyJ" + "a" * 12 + ".eyJ" + "b" * 400 + "." + "c" * 30 + "!",
        "xeyJ" + "a" * 12 + ".eyJ" + "b" * 20 + "." + "c" * 30, "😀 token=abcdefghijklmnop 😀 AKIA" + "Q" * 30, "deadbeef" * 40, "a" * 100_000 + "://u:p@", "eyJ" * 30_000, None, "",
    ]
    df = spark.createDataFrame([(i, t) for i, t in enumerate(texts)], "doc_id long, text string")
    got = {r.doc_id: r.spans for r in secrets.report(df).collect()}
    for i, t in enumerate(texts):
        assert got[i] == ",".join(f"{k}:{a}:{b}" for a, _, b, k in sorted(plain_masked(t or "")[1])), i
    kinds = {x.split(":")[0] for s in got.values() for x in s.split(",") if x}
    assert kinds == {r.kind for r in secrets.RULES}
    masked = {r.doc_id: r.text for r in secrets.masked(df).collect()}
    assert masked == {i: None if t is None else plain_masked(t)[0] for i, t in enumerate(texts)}
    assert masked[0] == "<github>" and masked[2] == "<slack>" and masked[6] == "<pem>" and masked[12] == "<jwt>!"


def test_run_and_awkward_rows(spark, stages):
    assert corpus_pipeline.run(spark, SF).count() == stages[-1].count()
    for rows in (awkward(), []):
        df = spark.createDataFrame(rows, SCHEMA)
        for _, f in corpus_pipeline.STAGES:
            df = f(spark, df, SF)
        df.collect()
