"""Benchmark decontamination by a distributed positional inverted index.

The index stores, for each term of the benchmark, its postings (document, position) in the training texts: segments that
each task sorts by term, written as Parquet in the shared folder. Terms that no item has can match nothing and are not
stored. A query window asks first for its rarest terms: their lists are shifted by the term's offset and intersected (as
groups of document, item and shift), and only where these agree are the lists of all terms of the window
intersected, again by shift. A bounded Bloom filter of candidate documents keeps the second step from moving the whole
index. Proximity matches come from the same lists: an item is near in a document where its two rarest terms stand at most NEAR words apart,
either one first.

Documents are known by a 64-bit hash of doc_id and text, so rows that share a doc_id but not a text stay apart.
Benchmark tables are joined by broadcast only while they have at most BROADCAST_ROWS entries (a row of windows counts as many as it holds).

Defined results: null texts have no words; an item without words matches nothing and one shorter than WINDOW is one window; repeated
documents each get a row, repeated items count once; empty tables give no rows, or no hits; extra columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from rulemill.llm import bloom
from rulemill.llm.common import Scratch, ascii_lower, materialise

WINDOW = 13
#: Rarest terms of a window whose lists are intersected before the others.
PROBES = 2
#: Words between which two terms are near.
NEAR = 5
#: A document is contaminated from one hit word in so many on.
SHARE = 20
BROADCAST_ROWS = 500_000
#: A term no text can have; its posting carries the document's row.
ROW = "\x01"


def terms_of(text: Column) -> Column:
    """Words in order, perhaps with an empty string at either end."""
    return F.split(ascii_lower(F.coalesce(text, F.lit(""))), r"[\x00-\x2F\x3A-\x60\x7B-\x7F]+")


def count_words(words: str) -> Column:
    return (F.size(words) - F.when(F.get(words, F.lit(0)) == "", 1).otherwise(0) - F.when((F.size(words) > 1) & (F.element_at(words, -1) == ""), 1).otherwise(0)).cast("bigint")


def small(df: DataFrame, rows: int) -> DataFrame:
    """df, to be broadcast if it has few enough rows."""
    return F.broadcast(df) if rows <= BROADCAST_ROWS else df


def items_of(benchmark: DataFrame) -> DataFrame:
    """(ik, item_id, words) of each item with words; ik is its key."""
    rows = benchmark.select(F.xxhash64("item_id", "text").alias("ik"), "item_id", F.filter(terms_of(F.col("text")), lambda x: x != "").alias("words"))
    return rows.where(F.size("words") > 0).distinct()


def build_index(docs: DataFrame, terms: DataFrame, n_terms: int, tmp: Scratch) -> DataFrame:
    """Postings (k, doc_id, n_words, term: hash of the word, pos) of the given terms (column word), and one of ROW for each document."""
    vocabulary = terms.select("word", F.xxhash64("word").alias("term")).unionByName(docs.sparkSession.sql(f"SELECT '{ROW}' AS word, xxhash64('{ROW}') AS term"))
    rows = docs.select(F.xxhash64("doc_id", "text").alias("k"), "doc_id", terms_of(F.col("text")).alias("w"))
    rows = rows.select("k", "doc_id", count_words("w").alias("n_words"), F.posexplode(F.concat(F.array(F.lit(ROW)), "w")).alias("pos", "word"))
    postings = rows.join(small(vocabulary, n_terms), "word").select("k", "doc_id", "n_words", "term", "pos")
    return tmp.keep(postings.sortWithinPartitions("term"), "postings")


def is_row() -> Column:
    return F.col("term") == F.xxhash64(F.lit(ROW))


def windows_of(items: DataFrame, index: DataFrame) -> DataFrame:
    """(ik, wins): an item's windows (s: start, n: length, need: offsets of its rarest terms), without those with an absent term."""
    frequency = index.where(~is_row()).groupBy("term").count()
    places = items.select("ik", F.posexplode("words").alias("o", "word")).withColumn("term", F.xxhash64("word"))
    counted = places.join(frequency, "term", "left").groupBy("ik").agg(F.sort_array(F.collect_list(F.struct("o", F.coalesce("count", F.lit(0)).alias("c")))).alias("ps"))
    wins = F.expr(f"""
        transform(sequence(0, greatest(0, size(ps) - {WINDOW})), s -> named_struct('s', s, 'n', least({WINDOW}, size(ps)),
          'rare', slice(array_sort(transform(slice(ps, s + 1, {WINDOW}), x -> named_struct('c', x.c, 'o', x.o))), 1, {PROBES})))""")
    counted = counted.select("ik", wins.alias("w"))
    return counted.select("ik", F.expr("transform(filter(w, x -> x.rare[0].c > 0), x -> named_struct('s', x.s, 'n', x.n, 'need', x.rare.o))").alias("wins")).where(F.size("wins") > 0)


def find_windows(index: DataFrame, items: DataFrame, n_items: int, n_places: int, tmp: Scratch) -> DataFrame:
    """(k, ik, item_id, shift, hits): for each alignment of an item with a document, the item offsets inside windows that occur there in full."""
    windows = tmp.keep(windows_of(items, index), "windows")
    n_windows = windows.agg(F.coalesce(F.sum(F.size("wins")), F.lit(0))).first()[0]
    places = items.select("ik", F.posexplode("words").alias("o", "word")).select("ik", "o", F.xxhash64("word").alias("term"))
    probes = windows.select("ik", F.explode(F.array_distinct(F.flatten("wins.need"))).alias("o")).join(small(places, n_places), ["ik", "o"])
    listed = index.select("k", "term", "pos").join(small(probes, n_places), "term").select("k", "ik", (F.col("pos") - F.col("o")).alias("shift"), "o")
    aligned = listed.groupBy("k", "ik", "shift").agg(F.collect_set("o").alias("got")).join(small(windows, n_windows), "ik")
    aligned = aligned.withColumn("wins", F.expr("filter(wins, w -> size(array_except(w.need, got)) = 0)")).where(F.size("wins") > 0)
    candidates = tmp.keep(aligned.select("k", "ik", "shift", F.expr("transform(wins, w -> named_struct('s', w.s, 'n', w.n))").alias("wins")), "candidates")
    # all the other terms of these windows, at their places
    asked = candidates.select("k", "ik", "shift", F.explode(F.expr("array_distinct(flatten(transform(wins, w -> sequence(w.s, w.s + w.n - 1))))")).alias("o"))
    asked = asked.join(small(places, n_places), ["ik", "o"]).withColumn("pos", F.col("shift") + F.col("o"))
    there = bloom.Filter(candidates.select("k").distinct(), "k").possible(index.where(~is_row()).select("k", "term", "pos"), "k")
    found = asked.join(there, ["k", "term", "pos"]).groupBy("k", "ik", "shift").agg(F.collect_set("o").alias("got"))
    found = found.join(candidates, ["k", "ik", "shift"])
    whole = "filter(wins, w -> size(array_intersect(got, sequence(w.s, w.s + w.n - 1))) = w.n)"
    hits = F.expr(f"array_distinct(flatten(transform({whole}, w -> sequence(w.s, w.s + w.n - 1))))")
    found = found.withColumn("hits", hits).where(F.size("hits") > 0)
    return found.join(small(items.select("ik", "item_id"), n_items), "ik").select("k", "ik", "item_id", "shift", "hits")


def rarest_pairs(items: DataFrame, index: DataFrame) -> DataFrame:
    """(item_id, first, second): the two rarest terms of each item, by postings, then by the word; items with one term only have none."""
    frequency = index.where(~is_row()).groupBy("term").count()
    words = items.select("ik", "item_id", F.explode(F.array_distinct("words")).alias("word")).withColumn("term", F.xxhash64("word"))
    counted = words.join(frequency, "term", "left").select("ik", "item_id", F.struct(F.coalesce("count", F.lit(0)).alias("c"), "word", "term").alias("t"))
    rare = counted.groupBy("ik", "item_id").agg(F.slice(F.sort_array(F.collect_list("t")), 1, 2).alias("t")).where((F.size("t") == 2) & (F.col("t")[0]["c"] > 0))
    return rare.select("item_id", F.col("t")[0]["term"].alias("first"), F.col("t")[1]["term"].alias("second"))


def near(index: DataFrame, pairs: DataFrame, n_pairs: int, within: int = NEAR) -> DataFrame:
    """Proximity: (k, first, second, pos, other) where the two terms of a pair (first, second) stand at most `within` words apart, either side. Cells of that many words meet their neighbours."""
    pairs = pairs.select("first", "second").distinct()
    cell = lambda c: F.floor(F.col(c) / within)
    postings = index.select("k", "term", "pos")
    a = postings.join(small(pairs, n_pairs), F.col("term") == F.col("first")).select("k", "first", "second", "pos", F.explode(F.array(*(cell("pos") + i for i in (-1, 0, 1)))).alias("cell"))
    b = postings.withColumnsRenamed({"term": "second", "pos": "other"}).join(small(pairs.select("second").distinct(), n_pairs), "second").withColumn("cell", cell("other"))
    return a.join(b, ["k", "second", "cell"]).where(F.abs(F.col("pos") - F.col("other")) <= within).select("k", "first", "second", "pos", "other")


def contamination(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    """(k, doc_id, n_words, n_hit, n_items, items_sha256, contaminated, n_near: items near) of every document."""
    with Scratch(docs.sparkSession, "decontaminate") as tmp:
        items = tmp.keep(items_of(benchmark), "items")
        # there are no more terms than places of terms, and no more pairs than items
        n_items, n_places = items.agg(F.count("*"), F.coalesce(F.sum(F.size("words")), F.lit(0))).first()
        index = build_index(docs, items.select(F.explode("words").alias("word")).distinct(), n_places, tmp)
        found = tmp.keep(find_windows(index, items, n_items, n_places, tmp), "found")
        hit = found.select("k", F.explode(F.transform("hits", lambda o: o + F.col("shift"))).alias("pos")).distinct().groupBy("k").agg(F.count("*").alias("n_hit"))
        which = found.select("k", F.col("item_id").cast("string").alias("item")).distinct().groupBy("k").agg(F.sort_array(F.collect_set("item")).alias("items"), F.count("*").alias("n_items"))
        pairs = tmp.keep(rarest_pairs(items, index), "pairs")
        close = near(index, pairs, n_items).select("k", "first", "second").distinct().join(small(pairs, n_items), ["first", "second"])
        close = close.select("k", F.col("item_id").cast("string").alias("item")).distinct().groupBy("k").agg(F.count("*").alias("n_near"))
        rows = index.where(is_row()).select("k", "doc_id", "n_words")
        rows = rows.join(hit.join(which, "k").join(close, "k", "full"), "k", "left").withColumn("n_hit", F.coalesce("n_hit", F.lit(0).cast("bigint")))
        ids = F.array_join(F.coalesce("items", F.array().cast("array<string>")), ",")
        judged = rows.select(
            "k", "doc_id", "n_words", "n_hit", F.coalesce("n_items", F.lit(0).cast("bigint")).alias("n_items"),
            F.sha2(ids.cast("binary"), 256).alias("items_sha256"), ((F.col("n_hit") > 0) & (SHARE * F.col("n_hit") >= F.col("n_words"))).alias("contaminated"),
            F.coalesce("n_near", F.lit(0).cast("bigint")).alias("n_near"),
        )
        return materialise(judged, "contamination")


def drop_contaminated(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    """The documents that are not contaminated, with all their columns."""
    bad = contamination(docs, benchmark).where("contaminated").select("k").distinct()
    return bloom.without(docs, materialise(bad, "contaminated"), F.xxhash64("doc_id", "text"), "k")
