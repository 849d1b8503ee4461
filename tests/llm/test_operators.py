"""Each operator against a brute-force version or an exact round trip, and on nulls, empties, repeats and clashing names."""

import base64
import gzip
import hashlib
import re
import zlib
from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

from rulemill.llm.common import Scratch
from rulemill.llm import byte_bpe, chat_collapse, decontaminate, near_dedup, quality, queries, sanitize, sharding, toxicity, url_filter, warc

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, k string, kept string, spans string"


def docs(spark, texts):
    """Documents with columns whose names clash with those of the operators."""
    rows = [(i, t, "en", "s", len(t or ""), "k", "kept", "spans") for i, t in enumerate(texts)]
    return spark.createDataFrame(rows, SCHEMA)


BASIC = [None, "", " \n\t ", "one", "a b c d e f g h i j k l m n o p", "a b c d e f g h i j k l m n o p", "Ünïcode 🙂 " * 9, "w " * 30_000]


def repeated(spark):
    d = docs(spark, BASIC)
    return d.unionByName(d.where("doc_id = 4"))


def empty(spark):
    return spark.createDataFrame([], SCHEMA)


def bench_table(spark):
    return spark.createDataFrame([(1, "a b c d e f g h i j k l m n"), (2, None), (3, "one"), (3, "one"), (4, "?!")], "item_id long, text string")


OPERATORS = {
    "quality": lambda s, d: quality.quality_verdicts(d),
    "bpe": lambda s, d: byte_bpe.encode_documents(d, queries.rank_file(), queries.pattern()),
    "sharding": lambda s, d: sharding.assign_shards(d),
    "decontaminate": lambda s, d: decontaminate.contamination(d, bench_table(s)),
    "near_dedup": lambda s, d: near_dedup.near_duplicates(d),
    "sanitize": lambda s, d: sanitize.find_personal_data(d),
    "toxicity": lambda s, d: toxicity.toxicity(d, s.createDataFrame([(4, 1, 1), (5, 1, 0), (None, 1, 1), (6, 1, None)], "doc_id long, quality int, toxic int")),
}


@pytest.mark.parametrize("name", OPERATORS)
def test_edge_rows_each_get_a_result(spark, name):
    got = OPERATORS[name](spark, repeated(spark)).collect()
    assert Counter(r["doc_id"] for r in got) == Counter([*range(len(BASIC)), 4])
    assert OPERATORS[name](spark, empty(spark)).count() == 0


@pytest.mark.parametrize("stage", [quality.keep_good, near_dedup.drop_near_duplicates, sanitize.sanitise, lambda d: decontaminate.drop_contaminated(d, bench_table(d.sparkSession))])
def test_stages_return_the_columns(spark, stage):
    assert stage(repeated(spark)).columns == SCHEMA.replace(",", "").split()[::2]
    assert stage(empty(spark)).count() == 0


def test_bpe_equals_tiktoken(spark, sf):
    import tiktoken

    with open(queries.rank_file(), "rb") as f:
        ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
    other = tiktoken.Encoding("own", pat_str=queries.pattern(), mergeable_ranks=ranks, special_tokens={})
    rows = queries.documents(spark, sf).limit(60).unionByName(docs(spark, BASIC).select("doc_id", "text", "lang", "source", "n_chars"))
    got = byte_bpe.encode_documents(rows.select((F.col("doc_id") + 0).alias("doc_id"), "text"), queries.rank_file(), queries.pattern(), keep_ids=True)
    want = Counter()
    for r in rows.collect():
        ids = other.encode_ordinary(r["text"] or "")
        want[(r["doc_id"], len(ids), np.array(ids, "<u4").tobytes(), hashlib.sha256((r["text"] or "").encode()).hexdigest())] += 1
    assert Counter((r["doc_id"], r["n_tokens"], bytes(r["ids"]), r["decoded_sha256"]) for r in got.collect()) == want


def test_near_duplicates_equal_brute_force(spark):
    rng = np.random.default_rng(5)
    base = [" ".join(f"w{x}" for x in rng.integers(0, 3000, 120)) for _ in range(6)]
    texts = list(base)
    for b in base[:4]:
        for _ in range(25):  # near copies, some of which are near only to one another
            words = b.split()
            for j in rng.integers(0, 120, rng.integers(1, 14)):
                words[j] = f"x{rng.integers(0, 9999)}"
            texts.append(" ".join(words))
    texts += [base[0].upper(), None, "", "Solo", "solo", "two words"]

    def shingles(t):
        w = re.findall(r"[^\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m[0].lower(), t or ""))
        return {tuple(w)} if len(w) == 1 else set(zip(w, w[1:], strict=False))

    sets, root = [shingles(t) for t in texts], list(range(len(texts)))

    def top(i):
        while root[i] != i:
            i = root[i]
        return i

    for i in range(len(texts)):
        for j in range(i):
            if sets[i] and sets[j] and 100 * len(sets[i] & sets[j]) >= 80 * len(sets[i] | sets[j]):
                a, b = sorted((top(i), top(j)))
                root[b] = a
    got = {r["doc_id"]: (r["n_shingles"], r["component_id"], r["kept"]) for r in near_dedup.near_duplicates(docs(spark, texts)).collect()}
    assert got == {i: (len(sets[i]), top(i), top(i) == i) for i in range(len(texts))}


PERSONAL = {
    "email": re.compile(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+"),
    "ip": re.compile(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)"),
    "card": re.compile(r"[0-9]([\x20-]?[0-9])+"),
    "phone": re.compile(r"\+[0-9][\x20().0-9-]+[0-9]"),
}


def valid(kind, v):
    d = [int(c) for c in v if c in "0123456789"]
    luhn = sum(x if i % 2 == 0 else x * 2 - 9 * (x > 4) for i, x in enumerate(reversed(d)))
    return {"email": True, "ip": kind == "ip" and all(int(x) <= 255 for x in v.split(".")), "card": 13 <= len(d) <= 19 and luhn % 10 == 0, "phone": 9 <= len(d) <= 15}[kind]


def test_personal_data_equals_plain_patterns(spark):
    rng = np.random.default_rng(2)
    bits = ["1", "2", "34", "4111111111111111", "4111 1111-1111 1111", ".", ".", "@", "@", "a", "b-c", "_x", "+", "+1", "(", " ", " ", "-", "é", "🙂", "255", "256", "001", "a.b", "\n", "\x01"]
    texts = ["".join(rng.choice(bits, rng.integers(0, 60))) for _ in range(1500)] + ["x@a.b_c@d.e 1.2.3.4.5.6.7.8", "1 " * 20_000, "a" * 3000 + "@"]
    got = {r["doc_id"]: r for r in sanitize.find_personal_data(docs(spark, texts)).collect()}
    for i, t in enumerate(texts):
        spans = [(k, m.start(), m.end()) for k, p in PERSONAL.items() for m in p.finditer(t) if valid(k, m.group())]
        listed = ",".join(f"{k}:{s}:{e}" for k, s, e in spans)
        assert got[i]["spans"].startswith(listed) and got[i]["base_sha256"] == hashlib.sha256(listed.encode()).hexdigest(), t
        assert [got[i][f"n_{k}"] for k in PERSONAL] == [sum(x[0] == k for x in spans) for k in PERSONAL]


def test_revealing_terms_go(spark):
    filler = ["lorem ipsum dolor sit amet consectetur adipiscing elit sed do"] * 3
    secret = [f"number {i} of many: the zanzibarite writes from zan@example.com about thing{i} every week" for i in range(8)]
    other = [f"{'plain words about nothing at all ' * 20} {i} the week" for i in range(60)]
    rows = {r["doc_id"]: r["text"] for r in sanitize.sanitise(docs(spark, filler + secret + other)).collect()}
    assert all("zanzibarite" not in rows[i] and "[EMAIL]" in rows[i] and "[TERM]" in rows[i] for i in range(3, 11))
    assert rows[0] == filler[0] and rows[20] == other[9]


def flagged(spark, texts):
    return {(r["term"], r["action"]) for r in sanitize.revealing_terms(docs(spark, texts)).collect()}


def test_copies_leave_the_revealing_terms_unchanged(spark):
    secret = [f"number {i} of many: the zanzibarite writes from zan@example.com about thing{i} every week" for i in range(4)]
    other = [f"{'plain words about nothing at all ' * 20} {i} the week" for i in range(60)]
    once = flagged(spark, secret + other)
    assert ("zanzibarite", "removed") in once and flagged(spark, secret * 20 + other) == flagged(spark, (secret + other) * 3) == once


def test_terms_near_rarely_repeated_values_go(spark):
    secret = [f"number {i} of many: the zanzibarite writes from zan{i}@example.com about thing{i} every week" for i in range(12)]
    other = [f"{'plain words about nothing at all ' * 20} {i} of the many number, writes every week from" for i in range(300)]
    terms = flagged(spark, secret + other)
    assert ("zanzibarite", "removed") in terms and not {"number", "many", "writes", "week", "from", "the"} & {t for t, _ in terms}


def test_shards_obey_their_law(spark):
    rng = np.random.default_rng(1)
    texts = ["hot text " * 40] * 700 + [f"{'word ' * int(n)}{j}" for j, n in enumerate(rng.integers(1, 60, 700))] * 2
    rows = sharding.assign_shards(docs(spark, texts)).toPandas()
    assert len(rows) == len(texts) and set(rows["law"]) == {"bytes"} and rows["shard"].between(0, 39).all()
    sizes = rows.groupby("shard")["size"].sum()
    assert sizes.max() - sizes.min() < 0.1 * sizes.mean() and len(sizes) == 40
    assert all(sorted(g["slot"]) == list(range(len(g))) for _, g in rows.groupby("shard"))
    small = rows.merge(docs(spark, texts).select("doc_id", "text").toPandas(), on="doc_id").query("text != @texts[0]")
    assert (small.groupby("text")["shard"].nunique() == 1).all()  # equal texts stay together
    assert rows.set_index("doc_id")["text_crc32"][0] == zlib.crc32(texts[0].encode())


def test_warc_members_and_index(spark, tmp_path):
    html = ["<p>é</p>" * 30, None, "x", "<p>é</p>" * 30, "y\r\n\r\nWARC/1.1"]
    pages = spark.createDataFrame([(i, f"http://h/{i}\n", h, "x") for i, h in enumerate(html)], "page_id long, url string, html string, digest string")
    raw = warc.write_monolithic(warc.with_first(pages), f"{tmp_path}/raw").collect()
    members = spark.createDataFrame(warc.normalise(spark.createDataFrame(raw), f"{tmp_path}/members").collect())
    index = warc.read_index(members).collect()
    assert len(index) == 5
    whole = {r["path"]: open(r["path"], "rb").read() for r in index}
    for r in index:  # a member is a gzip file of its own, and the sidecar lists it
        member = gzip.decompress(whole[r["path"]][r["offset"] : r["offset"] + r["length"]])
        assert member.startswith(b"WARC/1.1\r\n") and r["record_id"].encode() in member
        assert f"{r['offset']} {r['length']} {r['record_id']} {r['record_type']}\n" in open(r["path"] + ".idx").read()
    got = {r["page_id"]: r for r in warc.archive_round_trip(pages).collect()}
    assert [got[i]["record_type"] for i in range(5)] == ["response", "response", "response", "revisit", "response"] and got[3]["refers_to"] == 0
    assert all(got[i]["payload_digest"] == hashlib.sha256((h or "").encode()).hexdigest() and got[i]["payload_bytes"] == len((h or "").encode()) for i, h in enumerate(html))
    assert warc.archive_round_trip(pages.limit(0)).count() == 0


def test_url_rules_and_list(spark):
    pages = spark.createDataFrame([(1, "http://a.COM/en/x"), (2, "https://www.example.com/en/71?q"), (3, None), (4, "no scheme"), (5, "http://spam.test/A/"), (6, "https://www.spam.test/A.html#f"), (7, "http://com/de/"), (8, "http://host?x://y/z")], "page_id long, url string")
    listed = spark.createDataFrame([("spam.test/A",), ("spam.test/A",), (None,)], "canonical_url string")
    got = {r["page_id"]: tuple(r)[1:] for r in url_filter.filter_urls(pages, listed, queries.URL_RULES).collect()}
    assert got[1] == ("a.com", "/en/x", "com/en/", "block") and got[2] == ("www.example.com", "/en/71", "example.com/en/7", "allow")
    assert got[3] == got[4] == ("", "", None, "allow") and got[5][3] == got[6][3] == "block" and got[7][2:] == (None, "allow") and got[8][:2] == ("host", "")
    assert url_filter.filter_urls(pages.limit(0), listed.limit(0), []).count() == 0


def test_only_maximal_conversations_stay(spark):
    def conv(n, *texts):
        return [(n, i, "user" if i % 2 == 0 else "bot", t) for i, t in enumerate(texts)]

    rows = conv(1, "a") + conv(2, "a", "b") + conv(3, "a", "b", "c") + conv(4, "a", "x") + conv(5, "a", "x") + [(6, 0, None, None), (None, 0, "user", "a")] + conv(7, *map(str, range(600)))
    got = chat_collapse.collapse_conversations(spark.createDataFrame(rows, "conv_id long, turn long, role string, text string")).collect()
    assert sorted((r["conv_id"], r["part"], r["n_turns"]) for r in got) == [(3, 0, 3), (4, 0, 2), (6, 0, 1), (7, 0, 256), (7, 1, 256), (7, 2, 88)]
    assert next(r["rendered"] for r in got if r["conv_id"] == 4) == "<|user|>\na<|end|>\n<|bot|>\nx<|end|>"


def test_phrases_and_proximity(spark):
    d = docs(spark, ["the quick brown fox jumps over the lazy dog", "fox the quick dog", None])
    terms = spark.createDataFrame([("quick",), ("fox",), ("dog",)], "word string")
    with Scratch(spark, "test") as tmp:
        index = decontaminate.build_index(d, terms, 3, tmp)
        pair = spark.sql("SELECT xxhash64('quick') AS first, xxhash64('fox') AS second")
        assert sorted((r["pos"], r["other"]) for r in decontaminate.near(index, pair, 1, 2).collect()) == [(2, 4), (3, 1)]


def test_toxicity_learns_subwords():
    rng = np.random.default_rng(3)
    plain = [" ".join(rng.choice(["the", "river", "stone", "green", "walks", "over", "under", "seven", "lamp"], 40)) for _ in range(160)]
    bad = [t + " moronic fool" if i % 2 else "you moron " + t for i, t in enumerate(plain[:80])]
    model = toxicity.train(plain[80:] + bad, [0] * 80 + [1] * 80)
    assert model.score("what a moronn you are, the stone", {}) > 0.5 > model.score("the green river walks over stone", {})
    assert toxicity.train(["a"], [0]).score("x", {}) < 0.5
    assert 0 <= model.score("", {}) <= 1 and 0 <= model.score(None, {}) <= 1


def test_quality_keeps_clean_and_drops_junk(spark, sf):
    rows = quality.quality_verdicts(queries.documents(spark, sf.replace("0.001", "0.01")))
    labels = spark.read.parquet(sf.replace("0.001", "0.01") + "/labels.parquet")
    got = {(r["quality"], r["kept"]): r["count"] for r in rows.where("NOT base_failed").join(labels, "doc_id").groupBy("quality", "kept").count().collect()}
    assert got.get((1, False), 0) == 0 and got[(0, False)] > 2 * got.get((0, True), 0)


def test_toxicity_reads_long_runs_to_their_end():
    assert toxicity.words_of("A " + "b" * 64) == ["a", "b" * 64]
    run = "".join(chr(97 + i % 26) for i in range(1000))
    pieces = toxicity.words_of(run)
    assert all(len(p) <= 64 for p in pieces) and pieces[0] + "".join(p[16:] for p in pieces[1:]) == run
    logits = np.zeros(toxicity.BUCKETS, np.float32)
    logits[toxicity.subwords("moron")] = 5
    model = toxicity.Model(logits, np.array([1.0, 0, 0, 0]), 0.0)
    assert model.score("green" * 40 + "moron", {}) > model.score("green" * 40, {})
