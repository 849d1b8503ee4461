"""Held-out accuracy, plain versions of what SQL cannot express, and edge rows of the operators on pages, urls and conversations."""

from collections import Counter, defaultdict
from math import log

import numpy as np
import pytest
import regex
from pyspark.sql import functions as F
from test_operators import PERSONAL, docs, empty, valid

import corpus_pipeline
from rulemill.llm import chat_collapse, near_dedup, queries, sanitize, sharding, toxicity, url_filter, warc


@pytest.mark.parametrize("scale,recall,flagged", [("0.1", 0.85, 0.01), ("0.01", 0.6, 0.03)])
def test_toxicity_on_held_out_rows(spark, sf, scale, recall, flagged):
    folder = sf.replace("0.001", scale)
    labels = spark.read.parquet(f"{folder}/labels.parquet").groupBy("doc_id").agg(F.max("toxic").alias("toxic"))
    rows = queries.op1_toxicity(spark, folder).where("held_out").join(labels, "doc_id")
    got = {(r["toxic"], r["predicted"]): r["count"] for r in rows.groupBy("toxic", "predicted").count().collect()}
    assert got[1, 1] >= recall * (got[1, 1] + got.get((1, 0), 0))
    assert got.get((0, 1), 0) <= flagged * (got[0, 0] + got.get((0, 1), 0))


def test_the_sample_is_bounded_and_ties_are_settled(spark):
    rows = docs(spark, [f"text {i}" for i in range(60)])
    rows = rows.unionByName(rows.where("doc_id < 5"))  # copies of an id add nothing
    labels = spark.createDataFrame([(i, i % 3 == 0) for i in range(60)], "doc_id long, toxic boolean").select("doc_id", F.col("toxic").cast("int").alias("toxic"), F.lit("x").alias("text"))
    once = toxicity.training_sample(rows, labels, 10)
    assert Counter(once[1]) == {0: 10, 1: 10} and sorted(zip(*once[:2], strict=True)) == sorted(zip(*toxicity.training_sample(rows, labels, 10)[:2], strict=True))
    assert sum(len(t) for t in toxicity.training_sample(rows, labels, 10, 30)[0]) <= 60  # 30 bytes a class


def test_packing_follows_the_dot_product():
    sizes = np.random.default_rng(4).integers(1, 100, (60, 3)).astype(float)
    share = sizes / (sizes.sum(axis=0) / 5)
    room, want = [[1.0] * 3 for _ in range(5)], [0] * 60
    for i in sorted(range(60), key=lambda i: -max(share[i])):
        want[i] = max(range(5), key=lambda b: (sum(w * s * r for w, s, r in zip(sharding.WEIGHTS, share[i], room[b], strict=True)), -b))
        room[want[i]] = [r - s for r, s in zip(room[want[i]], share[i], strict=True)]
    assert list(sharding.pack(sizes, 5)) == want


def test_copies_of_one_doc_id_are_split_among_shards(spark):
    rows = docs(spark, ["same " * 30]).select("text", F.lit(7).alias("doc_id")).crossJoin(spark.range(4000).select())
    sizes = [r["count"] for r in sharding.assign_shards(rows).groupBy("shard").count().collect()]
    assert len(sizes) == 40 and max(sizes) - min(sizes) < 60


def plain_terms(texts):
    """Revealing terms by the definition."""
    near, contexts = regex.compile(sanitize.WORD), defaultdict(set)
    for t in texts:
        for kind, p in PERSONAL.items():
            for m in p.finditer(t):
                if valid(kind, m.group()):
                    name = m.group().lower() if kind == "email" else "".join(c for c in m.group() if c.isdigit())
                    contexts[f"{kind} {name}"].add(t[max(0, m.start() - 80) : m.start()] + " | " + t[m.end() : m.end() + 80])
    pooled = defaultdict(set)
    for entity, around in contexts.items():
        known = len(around) >= sanitize.SUPPORT
        pooled[(entity, 0) if known else (entity.split(" ")[0], sanitize.PRIOR)] |= around
    distinct = set(texts)
    total = Counter(w for t in distinct for w in near.split(t.lower()))
    blocks = max(2.0, sum(t.count(" ") + 1 for t in distinct) / (2 * sanitize.CONTEXT / 6))
    best = {}
    for (_, prior), around in pooled.items():
        joint = Counter(w for a in around for w in set(near.split(a.lower())) if len(w) >= 3 and regex.search(r"\p{L}", w))
        for w, j in joint.items():
            if total[w] and (prior or j >= sanitize.SUPPORT):  # a word that the context's edge cuts may be none
                seen = j + prior * len(around) / blocks
                share = log(seen * blocks / ((max(total[w], j) + prior) * len(around))) / max(log(blocks / len(around)), log(2))
                best[w] = max(best.get(w, -9), share)
    return {(w, "removed" if s >= sanitize.REMOVE else "generalised") for w, s in best.items() if s >= sanitize.GENERALISE}


def test_revealing_terms_equal_the_plain_version(spark, sf):
    texts = [r["text"] or "" for r in queries.documents(spark, sf).collect()]
    texts += [f"{n} the zanzibarite4 writes from zan@example.com or 10.0.0.{n} about thing{n}x every week, {'words of all kinds ' * 9}" for n in range(9)] * 2
    want = plain_terms(texts)
    assert ("zanzibarite4", "removed") in want and {a for _, a in want} == {"removed", "generalised"}
    rows = docs(spark, texts)
    assert {(r["term"], r["action"]) for r in sanitize.revealing_terms(rows).collect()} == want
    actions = dict(want)
    for r in sanitize.find_personal_data(rows).collect():
        t = texts[r["doc_id"]]
        base = [(m.start(), m.end()) for k, p in PERSONAL.items() for m in p.finditer(t) if valid(k, m.group())]
        found = [("secret", m.start(), m.end()) for m in regex.finditer(r"(?<![0-9A-Za-z])[0-9A-Fa-f]{32,}(?![0-9A-Za-z])", t) if regex.search("[0-9]", m.group()) and regex.search("[A-Fa-f]", m.group())]
        words = [(m.group().lower(), m.start(), m.end()) for m in regex.finditer(r"[\p{L}\p{N}]+", t)]
        found += [(f"term_{a}", s, e) for a in ("removed", "generalised") for w, s, e in words if actions.get(w) == a]
        extra = [f"{k}:{s}:{e}" for k, s, e in found if not any(s < y and x < e for x, y in base)]
        assert ",".join(extra) == ",".join(x for x in r["spans"].split(",") if x.split(":")[0] not in PERSONAL), r["doc_id"]
        assert r["n_spans"] == len(base) + len(extra)


def test_positions_of_very_many_matches(spark):
    text = "é 1.2.3.4 x@y.zz " * 3000
    row = sanitize.find_personal_data(docs(spark, [text])).first()
    assert (row["n_ip"], row["n_email"]) == (3000, 3000)
    assert row["spans"].startswith("email:10:16,email:27:33,") and f"ip:{17 * 2999 + 2}:{17 * 2999 + 9}" in row["spans"]


def test_rows_that_share_a_doc_id(spark):
    words = [" ".join(f"{c}{i}" for i in range(40)) for c in "abc"]
    rows = spark.createDataFrame([(5, words[0], "x"), (5, words[1], "y"), (5, words[1], "y"), (9, words[1] + " more", "z"), (3, words[0] + " more", "z"), (7, words[2], "z"), (None, words[2], "n")], "doc_id long, text string, k string")
    got = Counter((r["doc_id"], r["component_id"], r["kept"]) for r in near_dedup.near_duplicates(rows).collect())
    assert got == Counter({(5, 3, False): 3, (9, 3, False): 1, (3, 3, True): 1, (7, 7, True): 1, (None, None, True): 1})
    kept = near_dedup.drop_near_duplicates(rows.unionByName(rows.where("doc_id = 3")))
    assert sorted(map(str, kept.collect())) == sorted(map(str, rows.where("doc_id in (3, 7) OR doc_id IS NULL").collect()))


def test_edge_rows_of_pages(spark):
    page = "<p>x</p>" * 30
    rows = [(2, "http://a.net/x", page, "d", 1), (2, "http://a.net/x", page, "d", 1), (1, None, page, "d", 1), (None, "http://a.net/x", "z", "d", 1), (3, "", None, "d", 1), (4, "http://b.net/y/", "", "d", 1)]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string, digest string, n_bytes long")
    got = Counter((r["page_id"], r["payload_bytes"], r["record_type"], r["refers_to"]) for r in warc.archive_round_trip(pages).collect())
    assert got == Counter({(2, 240, "revisit", 1): 2, (1, 240, "response", None): 1, (None, 1, "response", None): 1, (3, 0, "response", None): 1, (4, 0, "response", None): 1})
    named = pages.withColumnsRenamed({"digest": "host", "n_bytes": "rule"}).withColumn("verdict", F.lit("v"))
    listed = spark.createDataFrame([("a.net/x",), (None,), ("a.net/x",)], "canonical_url string")
    got = Counter((r["page_id"], r["verdict"]) for r in url_filter.filter_urls(named, listed, []).collect())
    assert got == Counter({(2, "block"): 2, (1, "allow"): 1, (None, "block"): 1, (3, "allow"): 1, (4, "allow"): 1})


def test_edge_rows_of_conversations(spark):
    schema = "conv_id long, turn long, role string, text string, n_turns long, h1 string, part string"
    rows = [(1, None, "user", "a", 0, "h", "p"), (1, 1, "bot", None, 0, "h", "p"), (2, None, "user", "a", 0, "h", "p"), (3, 0, None, "", 0, "h", "p"), (3, 0, None, "", 0, "h", "p"), (None, 0, "user", "a", 0, "h", "p"), (4, 0, "user", "long " * 20_000, 0, "h", "p")]
    got = {r["conv_id"]: (r["n_turns"], r["rendered"]) for r in chat_collapse.collapse_conversations(spark.createDataFrame(rows, schema)).collect()}
    assert set(got) == {1, 3, 4} and got[1] == (2, "<|user|>\na<|end|>\n<|bot|>\n<|end|>") and got[3][0] == 2
    assert chat_collapse.collapse_conversations(spark.createDataFrame([], schema)).count() == 0


def test_the_pipeline_takes_an_empty_table(spark, sf):
    now = empty(spark)
    for _, stage in corpus_pipeline.STAGES:
        now = stage(spark, now, sf)
        assert now.count() == 0
