"""The pipeline's stages on real small tables, each against a plain version, and the SQL twins of operators."""

import re

import duckdb
import pytest

import corpus_pipeline
from shapegraph.llm import quality_classifier
from shapegraph.llm.oracles import SQL
from shapegraph.llm.queries import queries

WORD = re.compile(r"[a-z0-9\u0080-\U0010ffff]+")
SF = "/root/testdata/sf0.001"


def test_stages_one_by_one(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    columns = docs.columns
    stages = dict(corpus_pipeline.STAGES)
    assert len(corpus_pipeline.STAGES) == 5

    good = stages["quality_classifier"](spark, docs, SF).cache()
    scores = {r["doc_id"]: r["score"] for r in quality_classifier.quality_scores(docs, spark.read.parquet(f"{SF}/labels.parquet")).collect()}
    assert {r["doc_id"] for r in good.collect()} == {i for i, s in scores.items() if s >= 0.5} and good.columns == columns

    single = stages["ngram_jaccard_join"](spark, good, SF).cache()
    words = re.compile(r"[^\x20\x09-\x0D]+")
    sets = {}
    for r in good.collect():
        w = words.findall(r["text"].translate({c: c + 32 for c in range(65, 91)}))
        sets[r["doc_id"]] = {tuple(w[k : k + 5]) for k in range(max(1, len(w) - 4))} if w else set()
    comp = {i: i for i in sets}
    ids = sorted(sets)
    for n, a in enumerate(ids):
        for b in ids[n + 1 :]:
            if comp[a] != comp[b] and sets[a] and sets[b] and 4 * min(len(sets[a]), len(sets[b])) >= 3 * max(len(sets[a]), len(sets[b])):
                both = len(sets[a] & sets[b])
                if 100 * both >= 75 * (len(sets[a]) + len(sets[b]) - both):
                    low, high = sorted((comp[a], comp[b]))
                    comp = {i: low if c == high else c for i, c in comp.items()}
    assert {r["doc_id"] for r in single.collect()} == {i for i, c in comp.items() if i == c} and single.columns == columns

    clean = stages["benchmark_decontamination"](spark, single, SF).cache()
    items = [" ".join(WORD.findall(r["text"].lower())) for r in spark.read.parquet(f"{SF}/benchmark.parquet").collect()]
    leaks = {r["doc_id"] for r in single.collect() if any(f" {i} " in f" {' '.join(WORD.findall(r['text'].lower()))} " for i in items)}
    left = {r["doc_id"] for r in clean.collect()}
    assert not leaks & left and left | leaks == {r["doc_id"] for r in single.collect()} and clean.columns == columns

    safe = stages["secret_scans"](spark, clean, SF).cache()
    assert safe.columns == columns and {r["doc_id"] for r in safe.collect()} == left
    before = {r["doc_id"]: r["text"] for r in clean.collect()}
    for r in safe.collect():
        assert not re.search(r"AKIA[A-Z0-9]{14,}|[0-9a-f]{16,}", r["text"]) and r["n_chars"] == len(r["text"])
        assert "[SECRET]" in r["text"] or r["text"] == before[r["doc_id"]]

    mix = stages["source_mixing"](spark, safe, SF).toPandas()
    assert set(mix.doc_id) == left and len(mix) == len(left) and mix.mix_order.is_unique
    ran = corpus_pipeline.run(spark, SF).toPandas()
    assert set(ran.doc_id) == left and list(ran.columns) == [*columns, "mix_slot", "mix_order"]


def test_pipeline_on_odd_tables(spark, tmp_path):
    """Null and empty texts, null and repeated ids, columns with the operators' own names, and empty tables."""
    text = lambda i: " ".join(f"word{i}x{j}" for j in range(30))
    rows = [(i, text(i), "en", f"s{i % 3}", 1, f"k{i}", "x", 0, "r", 1.0) for i in range(12)]
    rows += [(50, None, None, None, None, None, None, None, None, None), (51, "", "en", "s0", 0, None, None, None, None, None), (None, text("none"), "en", "s1", 1, None, None, None, None, None), rows[0]]
    schema = "doc_id long, text string, lang string, source string, n_chars long, row_key string, found_key string, uid long, own string, score double"
    labels = "doc_id long, quality int, toxic int"
    for name, docs in (("odd", rows), ("empty", [])):
        d = f"file://{tmp_path}/{name}"
        spark.createDataFrame(docs, schema).write.parquet(f"{d}/documents.parquet")
        spark.createDataFrame([], labels).write.parquet(f"{d}/labels.parquet")
        spark.createDataFrame([(1, text(3)), (2, None)] if docs else [], "item_id long, text string").write.parquet(f"{d}/benchmark.parquet")
        got = corpus_pipeline.run(spark, d).toPandas()
        assert list(got.columns) == [*spark.createDataFrame([], schema).columns, "mix_slot", "mix_order"]
        if docs:
            ids = sorted(got.doc_id.fillna(-1).astype(int))
            assert set(ids) <= {-1, *range(12), 50, 51} and 50 in ids and 51 in ids and 3 not in ids and len(ids) == len(set(ids))
        else:
            assert len(got) == 0


@pytest.mark.parametrize("name", sorted(SQL))
def test_sql_twins(spark, name):
    con = duckdb.connect()
    for t in ("documents", "pages"):
        con.execute(f"create view {t} as select * from '{SF}/{t}.parquet'")
    got = con.execute(SQL[name])
    columns = [c[0] for c in got.description]
    assert sorted(map(repr, got.fetchall())) == sorted(repr(tuple(r)) for r in queries()[name](spark, SF).select(*columns).collect())
