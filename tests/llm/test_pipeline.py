"""The pipeline against its stages, each judged by an independent version on that stage's own input."""

import re

import duckdb

import corpus_pipeline
from rulemill.llm.oracle import HITS, ORACLE


def test_stages_and_run(spark, sf, tmp_path):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    con = duckdb.connect()
    con.execute(f"CREATE VIEW benchmark AS SELECT * FROM read_parquet('{sf}/benchmark.parquet')")
    kept = []
    for n, (_, stage) in enumerate(corpus_pipeline.STAGES):
        path = f"{tmp_path}/{n}"
        out = stage(spark, docs, sf)
        assert n == 4 or sorted(out.columns) == sorted(docs.columns)
        out.write.parquet(path)
        kept.append((docs.toPandas(), spark.read.parquet(path).toPandas()))
        docs = spark.read.parquet(path)
    ids = [(set(a["doc_id"]), set(b["doc_id"])) for a, b in kept]

    def asked(table, sql, column):
        con.register("docs_now", kept[table][0])
        con.execute("CREATE OR REPLACE VIEW documents AS SELECT * FROM docs_now")
        return {r[0] for r in con.execute(f"SELECT doc_id FROM ({sql}) WHERE {column}").fetchall()}

    assert ids[0][1] == asked(0, ORACLE["op3_quality"], "kept")
    assert ids[1][1] == asked(1, ORACLE["op7_near_dedup"], "kept")
    assert ids[2][1] == asked(2, ORACLE["op6_decontaminate"], "NOT contaminated") and HITS
    assert ids[3][0] == ids[3][1] == ids[4][1]
    clean = kept[3][1]
    assert not clean["text"].str.contains(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+\.[A-Za-z0-9-]+").any()
    assert all(len(t) == n for t, n in zip(clean["text"], clean["n_chars"], strict=True))
    before = dict(zip(kept[3][0]["doc_id"], kept[3][0]["text"], strict=True))
    same = [i for i, t in zip(clean["doc_id"], clean["text"], strict=True) if t == before[i]]
    assert all(re.search(r"[@\d]", before[i]) for i in ids[3][0] - set(same))
    got = sorted(map(tuple, corpus_pipeline.run(spark, sf).collect()))
    assert got == sorted(kept[4][1].itertuples(index=False, name=None))
