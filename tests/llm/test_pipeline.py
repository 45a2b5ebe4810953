"""The pipeline's stages on small tables: what each keeps, columns, and odd rows."""

import random
from collections import Counter
from itertools import combinations

import corpus_pipeline as P
import pytest

from treebasin.session import materialise


def test_stages(spark, sf, docs):
    names = [n for n, _ in P.STAGES]
    assert names == ["toxicity", "near_duplicates", "benchmark_decontamination", "mixing", "sharding"]
    rows, kept = materialise(docs), {}
    for name, stage in P.STAGES:
        out = materialise(stage(spark, rows, sf))
        kept[name] = out
        if name != "sharding":
            assert out.columns == docs.columns
        if name in ("toxicity", "near_duplicates", "benchmark_decontamination"):
            assert out.exceptAll(rows).isEmpty()
        rows = out
    assert kept["near_duplicates"].count() < kept["toxicity"].count() <= docs.count()
    again = P.shingle_components(kept["near_duplicates"])
    assert again.where("doc_id <> component_id").isEmpty()
    assert P.decontaminate(kept["benchmark_decontamination"], spark.read.parquet(f"{sf}/benchmark.parquet")).where("contaminated").isEmpty()
    clean = P.decontaminate(kept["near_duplicates"], spark.read.parquet(f"{sf}/benchmark.parquet")).where("not contaminated")
    assert clean.count() == kept["benchmark_decontamination"].count()
    last = kept["sharding"].collect()
    assert Counter(r.doc_id for r in last) == Counter(r.doc_id for r in kept["mixing"].collect())


@pytest.mark.parametrize("k", range(5))
def test_odd_rows(spark, sf, odd, none, k):
    stage = P.STAGES[k][1]
    out = stage(spark, odd, sf)
    assert {"doc_id", "text", "lang", "source", "n_chars"} <= set(out.columns) and out.count() <= odd.count()
    assert stage(spark, none, sf).count() == 0


def _planted(seed=5):
    """Documents of 200 words, copies with words changed until a similarity of about 0.80 to 0.95, some just below 0.8, a chain, and copies of a hot text."""
    r = random.Random(seed)
    word = lambda: f"w{r.randrange(4000)}"
    rows = []
    for _ in range(60):
        base = [word() for _ in range(200)]
        rows.append(base)
        for changes in (1, 2, 3, 4, 5):
            copy = list(base)
            for k in r.sample(range(0, 200, 6), changes):
                copy[k] = word()
            rows.append(copy)
    hot = [word() for _ in range(120)]
    for k in range(80):
        rows.append(hot[:60] + [f"x{k}"] + hot[60:])
    chain = [word() for _ in range(150)]
    for k in range(12):
        rows.append(chain[k * 10 :] + [f"c{j}" for j in range(k * 10)])
    rows += [["one", "two"], ["One", "two"], ["one", "two", "three"]]
    return [(k, " ".join(x)) for k, x in enumerate(rows)]


def _brute(rows):
    sets = {k: (lambda w: {tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))} if w else set())((t or "").lower().split()) for k, t in rows}
    low = {k: k for k in sets}

    def top(k):
        while low[k] != k:
            k = low[k]
        return k

    pairs = set()
    for a, b in combinations(sorted(sets), 2):
        both = len(sets[a] & sets[b])
        if 5 * both >= 4 * (len(sets[a]) + len(sets[b]) - both):
            pairs.add((a, b))
            x, y = sorted((top(a), top(b)))
            low[y] = x
    return {k: top(k) for k in sets}, pairs


def test_near_copies_equal_brute_force(spark):
    rows = _planted()
    want, pairs = _brute(rows)
    assert len(pairs) > 400
    docs = spark.createDataFrame([(k, t, "en", "src1", len(t)) for k, t in rows], "doc_id long, text string, lang string, source string, n_chars long")
    kept = {r.doc_id for r in P.near_duplicates(spark, docs, None).collect()}
    assert kept == set(want.values())


def test_clashing_columns(spark, sf, docs):
    from pyspark.sql import functions as F

    wide = docs
    for c in ("_drop", "_id", "_c", "_n", "_p", "_t", "_h", "_r", "_k", "_row", "_shard", "_bucket", "_spot", "_map", "component_id", "tokens", "n_near", "places"):
        wide = wide.withColumn(c, F.lit("clash"))
    for _, stage in P.STAGES:
        got, plain = stage(spark, wide, sf), stage(spark, docs, sf)
        assert got.select("doc_id", "text").exceptAll(plain.select("doc_id", "text")).isEmpty() and got.count() == plain.count()
        assert set(wide.columns) <= set(got.columns) and got.where("_t = 'clash'").count() == got.count()


def test_near_copies_of_table(spark, docs):
    rows = [(r.doc_id, r.text) for r in docs.select("doc_id", "text").collect()]
    want, _ = _brute(rows)
    assert {r.doc_id: r.component_id for r in P.shingle_components(docs).collect()} == want
