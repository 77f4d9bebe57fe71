"""The queries' contracts on the smallest tables, and the pipeline's stages."""

import pyarrow.dataset as ds
import pytest

import __spark_entry__
import corpus_pipeline
from linrec.llm import queries
from linrec.llm.common import materialize


def test_all_are_registered():
    names = __spark_entry__.queries()
    assert "pipeline" in names and [sum(n.startswith(f"op{k}_") for n in names) for k in range(1, 11)] == [1] * 10


def test_stages(spark, sf_dir):
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    columns, before = docs.columns, docs.count()
    for name, stage in corpus_pipeline.STAGES[:-1]:
        docs = materialize(stage(spark, docs, sf_dir), name)
        assert docs.columns == columns
        assert docs.count() <= before
        before = docs.count()
    pieces = corpus_pipeline.STAGES[-1][1](spark, docs, sf_dir)
    assert {r["doc_id"] for r in pieces.collect()} == {r["doc_id"] for r in docs.collect()}


def test_stages_by_brute_force(spark, sf_dir):
    """Each stage's rows on its own input, by the operators' row-wise results and plain comparisons of all pairs."""
    import re

    from pyspark.sql import functions as F

    from linrec.llm import langid, quality
    from test_operators import brute_copies

    stages = dict(corpus_pipeline.STAGES)
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    ids = lambda df: sorted(r["doc_id"] for r in df.select("doc_id").collect())
    found = langid.identify(docs).where((F.col("lang_pred") != "und") & (F.col("score") >= 0.5))
    one = materialize(stages["language_id"](spark, docs, sf_dir), "one")
    assert ids(one) == ids(found)
    two = materialize(stages["quality_classifier"](spark, one, sf_dir), "two")
    assert ids(two) == ids(quality.resample(one, spark.read.parquet(f"{sf_dir}/labels.parquet")).where("selected"))
    sets = {}
    for r in two.collect():
        w = re.findall(r"[^\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m[0].lower(), r["text"] or ""))
        sets[r["doc_id"]] = {tuple(w[i : i + 5]) for i in range(len(w) - 4)} if len(w) >= 5 else {tuple(w)} if w else set()
    group = {i: i for i in sets}
    order = sorted(sets)
    for k, a in enumerate(order):
        for b in order[:k]:
            n = len(sets[a] & sets[b])
            if n and 100 * n >= 80 * len(sets[a] | sets[b]) and group[a] != group[b]:
                low, high = sorted((group[a], group[b]))
                group = {i: low if g == high else g for i, g in group.items()}
    three = materialize(stages["near_dedup"](spark, two, sf_dir), "three")
    assert ids(three) == sorted(set(group.values()))
    items = [(r["item_id"], r["text"]) for r in spark.read.parquet(f"{sf_dir}/benchmark.parquet").collect()]
    copies = {d for d, _ in brute_copies([(r["doc_id"], r["text"]) for r in three.collect()], items)}
    four = materialize(stages["decontamination"](spark, three, sf_dir), "four")
    assert ids(four) == sorted(set(ids(three)) - copies)
    spans = {}
    for r in stages["best_fit_packing"](spark, four, sf_dir).collect():
        spans.setdefault(r["sequence_id"], []).append((r["offset"], r["length"]))
    for x in spans.values():
        ends = [o + n for o, n in sorted(x)]
        assert [o for o, _ in sorted(x)] == [0, *ends[:-1]] and ends[-1] <= 4096


def test_stages_on_an_empty_table(spark, sf_dir):
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").limit(0)
    for name, stage in corpus_pipeline.STAGES:
        docs = materialize(stage(spark, docs, sf_dir), name)
        assert docs.count() == 0


def test_held_out_accuracy(spark, sf_dir):
    sf = sf_dir.replace("sf0.001", "sf0.01")
    langs = {r["doc_id"]: r["lang"] for r in spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "lang").collect()}
    held = [r for r in queries.op1_language_id(spark, sf).collect() if r["held_out"]]
    assert sum(langs[r["doc_id"]] == r["lang_pred"] for r in held) >= 0.99 * len(held)


def test_quality_agrees_with_labels(spark, sf_dir):
    sf = sf_dir.replace("sf0.001", "sf0.01")
    labels = {r["doc_id"]: r["quality"] for r in spark.read.parquet(f"{sf}/labels.parquet").collect()}
    got = {r["doc_id"]: r["selected"] for r in queries.op9_quality_classifier(spark, sf).collect()}
    good = [got[i] for i, q in labels.items() if q == 1 and i in got]
    bad = [got[i] for i, q in labels.items() if q == 0 and i in got]
    assert sum(good) >= 0.99 * len(good) and sum(bad) <= 0.25 * len(bad)


@pytest.mark.parametrize("name", list(queries.oracle_sql()))
def test_against_sql(spark, sf_dir, name):
    import duckdb
    import pandas as pd

    con = duckdb.connect()
    for t in ("documents", "pages", "embeddings"):
        files = ds.dataset(f"{sf_dir}/{t}.parquet").files
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM read_parquet({files})")
    plain = lambda v: None if v is None or v is pd.NA or v != v else int(v) if isinstance(v, float) and v == int(v) else v
    rows = lambda df, c: sorted(repr(tuple(map(plain, r))) for r in df[c].astype(object).itertuples(index=False, name=None))
    got, want = queries.queries()[name](spark, sf_dir).toPandas(), con.execute(queries.oracle_sql()[name]).df()
    c = sorted(got.columns)
    assert c == sorted(want.columns) and [re.replace("np.int64(", "") for re in rows(got, c)] == [re.replace("np.int64(", "") for re in rows(want, c)]
