import duckdb
import numpy as np
import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from streamtree.llm import embed_dedup, queries, simhash
from streamtree.llm.embed_dedup import Plan

SF = "/root/testdata/sf0.001"


def components_by_hand(near):
    label = np.arange(len(near))
    while True:
        new = np.array([min(label[i], label[row].min(initial=label[i])) for i, row in enumerate(near)])
        if (new == label).all():
            return label
        label = new


def clouds(seed=1, n=300, d=32):
    rng = np.random.RandomState(seed)
    base = rng.standard_normal((n, d))
    near = base[:80] + 0.1 * rng.standard_normal((80, d)) * rng.uniform(0.2, 1.6, (80, 1))
    far = np.repeat(base[:3], 30, axis=0) + 0.05 * rng.standard_normal((90, d))
    return np.vstack([base, near, far, base[:20], 3 * base[20:25]]).astype(np.float32)


@pytest.mark.parametrize("most", [4096, 8])
def test_embedding_links(spark, most):
    x = clouds()
    rows = [(i, v.tolist(), 0) for i, v in enumerate(x)]
    got = {r["vec_id"]: r for r in embed_dedup.near_duplicates(spark.createDataFrame(rows, "vec_id long, embedding array<float>, n_links int"), most=most).collect()}
    u = x.astype(float)
    u /= np.linalg.norm(u, axis=1)[:, None]
    near = u @ u.T >= 0.95
    np.fill_diagonal(near, False)
    links = np.array([got[i]["n_links"] for i in range(len(x))])
    assert links.sum() >= 0.98 * near.sum() and (links <= near.sum(1)).all()
    label = components_by_hand(near)
    assert np.mean([got[i]["component_id"] == label[i] for i in range(len(x))]) > 0.97
    assert all(r["kept"] == (r["vec_id"] == r["component_id"]) for r in got.values())


def test_odd_vectors(spark):
    nan, inf = float("nan"), float("inf")
    rows = [(1, [1.0, 0.0]), (2, [1.0, 0.0]), (3, None), (4, [0.0, 0.0]), (5, [nan, 1.0]), (6, [inf, 1.0]), (7, [None, 1.0]), (8, []), (9, [1.0]), (10, [2.0, 0.001]), (None, [1.0, 0.0]), (11, [1.0, 0.0, 0.0])]
    got = {r["vec_id"]: (r["n_links"], r["component_id"], r["kept"]) for r in embed_dedup.near_duplicates(spark.createDataFrame(rows, "vec_id long, embedding array<float>")).collect()}
    assert got[1] == (2, 1, True) and got[2] == (2, 1, False) and got[10] == (2, 1, False)
    assert all(got[i] == (0, i, True) for i in (3, 4, 5, 6, 7, 8, 9, 11)) and got[None] == (0, None, False)
    assert embed_dedup.near_duplicates(spark.createDataFrame([], "vec_id long, embedding array<float>")).count() == 0


def test_calibration():
    for n in (10, 1_000, 1_000_000):
        p = Plan.fit(n, 0.95, 0.995)
        assert p.tables >= 4 and p.k >= 1 and 0 <= p.count <= p.tables
    rng = np.random.RandomState(0)
    a = rng.standard_normal((4000, 48))
    a /= np.linalg.norm(a, axis=1)[:, None]
    b = rng.standard_normal((4000, 48))
    b -= (a * b).sum(1)[:, None] * a
    b /= np.linalg.norm(b, axis=1)[:, None]
    b = 0.95 * a + np.sqrt(1 - 0.95**2) * b  # pairs exactly at the threshold
    p, known = Plan.fit(5000, 0.95, 0.995), {}
    (la, ca), (lb, cb) = p.place(a, known), p.place(b, known)
    close = np.abs(la - lb) <= embed_dedup.WINDOW
    assert ((close & (ca == cb)).any(1) & (close.sum(1) >= p.count)).mean() > 0.97


@pytest.mark.parametrize("name", sorted(queries.oracle_sql()))
def test_against_sql(spark, name):
    con = duckdb.connect()
    for t in ("documents", "benchmark", "conversations", "embeddings"):
        con.execute(f"create view {t} as select * from '{SF}/{t}.parquet'")
    own = queries.queries()[name](spark, SF)
    want = con.execute(queries.oracle_sql()[name]).df()[own.columns]
    assert sorted(map(str, want.astype(object).itertuples(index=False, name=None))) == sorted(map(str, own.toPandas().astype(object).itertuples(index=False, name=None)))


def test_pipeline_step_by_step(spark):
    """Each stage by plain means over the rows that the one before kept."""
    from tests.llm.test_text_operators import PATH, hits_by_hand, print_by_hand
    from tokenizers import Tokenizer

    docs = spark.read.parquet(f"{SF}/documents.parquet")
    stages = dict(corpus_pipeline.STAGES)
    good = stages["quality"](spark, docs, SF).cache()
    labels = {r["doc_id"]: r["quality"] for r in spark.read.parquet(f"{SF}/labels.parquet").collect()}
    kept = {r["doc_id"] for r in good.collect()}
    assert np.mean([(i in kept) == bool(q) for i, q in labels.items()]) > 0.95
    rows = {r["doc_id"]: r["text"] for r in good.collect()}
    ids = sorted(rows)
    fps = np.array([print_by_hand(rows[i]) for i in ids], np.uint64)
    label = components_by_hand(np.bitwise_count(fps[:, None] ^ fps[None, :]) <= 2)
    want = {ids[k] for k in range(len(ids)) if label[k] == k}
    single = stages["near_duplicates"](spark, good, SF).cache()
    assert {r["doc_id"] for r in single.collect()} == want
    items = [(r["item_id"], r["text"]) for r in spark.read.parquet(f"{SF}/benchmark.parquet").collect()]
    want = {i for i in want if hits_by_hand(rows[i], items)[1] == 0}
    clean = stages["decontamination"](spark, single, SF).cache()
    assert {r["doc_id"] for r in clean.collect()} == want
    private = stages["personal_data"](spark, clean, SF).cache()
    assert all(x.columns == docs.columns for x in (good, single, clean, private))
    import re

    known = lambda t: set(re.findall(r"\b\d{16}\b|[\w.]+@\S+\.com|\b\d+\.\d+\.\d+\.\d+\b|\(\d{3}\) 555-\d{4}|[0-9a-f]{40}", t))
    for r in private.collect():
        assert not known(rows[r["doc_id"]]) & known(r["text"]) and r["n_chars"] == len(r["text"])
        if not known(rows[r["doc_id"]]) and not re.search(r"\d{3}|@", rows[r["doc_id"]]):
            assert r["text"] == rows[r["doc_id"]]
    library = Tokenizer.from_file(PATH)
    texts = {r["doc_id"]: r["text"] for r in private.collect()}
    out = {r["doc_id"]: r["ids"] for r in stages["tokens"](spark, private, SF).collect()}
    assert out == {i: library.encode(t, add_special_tokens=False).ids for i, t in texts.items()}
    assert {r["doc_id"] for r in corpus_pipeline.run(spark, SF).select("doc_id").collect()} == set(out)


def test_stages_on_odd_rows(spark, odd_docs, no_docs):
    for docs in (odd_docs.withColumn("score", F.lit("clash")).withColumn("fp", F.lit(1)), no_docs):
        n = docs.count()
        for name, stage in corpus_pipeline.STAGES:
            out = stage(spark, docs, SF)
            assert out.count() <= n
            if name != "tokens":
                assert out.columns == docs.columns
    kept = [r["doc_id"] for r in dict(corpus_pipeline.STAGES)["near_duplicates"](spark, odd_docs, SF).collect()]
    assert 1 in kept and not {2, 11} & set(kept) and kept.count(None) == 2


def test_everything_is_registered():
    assert [n.split("_")[0] for n in queries.queries()] == [f"op{i}" for i in range(1, 11)]
    assert simhash.segments(3) == [(0, 21), (21, 22), (43, 21)]
