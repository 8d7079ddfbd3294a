import duckdb
import numpy as np
from helpers import DOCS, docs_of, odd_docs
from hypothesis import given, settings
from hypothesis import strategies as st

from propbounds.llm import exact_dedup as D


@settings(max_examples=30, deadline=None)
@given(n=st.integers(0, 400), seed=st.integers(0, 9))
def test_perfect_hash_is_minimal_and_survives_storage(n, seed):
    keys = np.random.default_rng(seed).integers(0, 2**63, (n, 4), dtype=np.uint64)
    mph = D.PerfectHash.build(keys)
    assert sorted(mph.slots(keys)) == list(range(n))
    loaded = D.PerfectHash.loads(mph.sizes.tolist(), mph.dumps())
    assert (loaded.slots(keys) == mph.slots(keys)).all()


def test_strangers_are_told_apart_by_their_bytes(spark):
    history = docs_of(spark, [f"old {i}" for i in range(200)])
    new = docs_of(spark, [f"new {i}" for i in range(200)] + ["old 3", "old 4"], start=1000)
    got = {r["doc_id"]: r for r in D.exact_dedup(new, history).collect()}
    assert sum(r["member"] for r in got.values()) == 2
    assert got[1200]["group_size"] == 2 and got[1200]["keep_id"] == 1200
    assert all(r["kept"] for r in got.values())


def test_history_keeps_a_larger_id(spark):
    got = D.exact_dedup(docs_of(spark, ["x"], start=1), docs_of(spark, ["x", "y"], start=50)).first()
    assert (got["keep_id"], got["group_size"], got["kept"]) == (50, 2, False)


def test_query_equals_sql(spark, tmp_path):
    odd_docs(spark).where("doc_id IS NOT NULL").select("doc_id", "text").distinct().coalesce(1).write.parquet(str(tmp_path / "documents.parquet"))
    got = sorted(map(tuple, D.op6_exact_dedup(spark, str(tmp_path)).collect()))
    con = duckdb.connect()
    con.execute(f"CREATE VIEW documents AS SELECT * FROM '{tmp_path}/documents.parquet/*.parquet'")
    assert got == sorted(tuple(r) for r in con.execute(D.OP6_SQL).fetchall())


def test_stage_and_odd_rows(spark):
    docs = odd_docs(spark)
    kept = D.keep_first_copies(docs)
    assert kept.columns == docs.columns
    ids = [r["doc_id"] for r in kept.select("doc_id").collect()]
    assert sorted(i for i in ids if i is not None) == [1, 2, 3, 4, 5, 6, 8, 9, 50] and ids.count(None) == 1
    assert D.keep_first_copies(docs.limit(0)).count() == 0


def test_rows_are_told_by_id_and_text(spark):
    pairs = [(5, "x"), (5, "y"), (9, "x"), (None, "x"), (None, "lone"), (None, "other"), (None, "other"), (7, "y "), (7, "z"), (7, "z"), (None, None)]
    docs = spark.createDataFrame([(i, t, "en", "s", 1) for i, t in pairs], DOCS)
    kept = [(r["doc_id"], r["text"]) for r in D.keep_first_copies(docs).collect()]
    want = [(5, "y"), (9, "x"), (None, "lone"), (None, "other"), (7, "y "), (7, "z"), (None, None)]
    assert sorted(kept, key=str) == sorted(want, key=str)
