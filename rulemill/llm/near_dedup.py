"""Near-duplicate documents by circulant MinHash, banding and exact Jaccard verification.

Signatures: a text's distinct 2-word shingles are hashed into a space of SPACE_BITS bits and moved by a first permutation; the
k-th coordinate is the minimum of a second permutation shifted circularly by k. Two permutations give all coordinates, and
a shift is a slice of one table.

Texts with equal shingle sets become one class first, so exact copies never meet in a bucket. Classes that share a band are candidates.
Within a bucket no two members are paired blindly: each is compared with the bucket's leader, the member that shares most buckets with most others; the links found are
joined into components, and buckets whose members are all in one component are done. The others are compared with a further
pivot, members of other components only; what then remains across components is paired by exact prefix filtering on the rarest shingles. So a
large group of near copies, or of texts that share one passage, does not cost the square of its size, and no candidate is dropped.

Shingles are compared as 64-bit hashes of full sets. With 40 bands of 6 a pair of similarity 0.8 is missed with a chance of
5e-6, one of 0.85 with 1e-8.

Defined results: null texts and texts without words have an empty set, are linked with nothing and kept; a text of one word is one shingle;
rows that share a doc_id are one document, linked with whatever one of its texts is linked with, and each row has the size of its own set; rows
without a doc_id have no component and are kept; an empty table gives no rows; extra columns are ignored by near_duplicates and carried by
drop_near_duplicates, which keeps of the rows of one doc_id that with the smallest text, then the smallest hash of its columns.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rulemill.llm import bloom
from rulemill.llm.common import Scratch, materialise
from rulemill.llm.components import connected

BANDS, ROWS = 40, 6
SPACE_BITS = 20
#: Linked from 80 shared of 100 united shingles on.
SHARED, UNITED = 80, 100
PIVOTS = 1
#: Buckets of more members than HOT are spread over SALTS parts when they meet what is known of the bucket.
HOT, SALTS = 1000, 64
#: Rows that a task turns into Python values at a time.
BATCH = 512
SEED = 20_011
LOWER = bytes.maketrans(b"ABCDEFGHIJKLMNOPQRSTUVWXYZ", b"abcdefghijklmnopqrstuvwxyz")
#: Odd multipliers of the mixing steps.
M1, M2, M3 = (np.uint64(x) for x in (0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F, 0xBF58476D1CE4E5B9))


def _mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(31))) * M3
    return x ^ (x >> np.uint64(29))


def small_batches(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Slices of BATCH rows, so that what is made of a batch is small however large it is."""
    for batch in batches:
        for at in range(0, len(batch), BATCH):
            yield batch.slice(at, BATCH)


def shingle_set(text: str | None) -> np.ndarray:
    """Sorted distinct 64-bit hashes of the 2-word shingles."""
    from xxhash import xxh3_64_intdigest

    words = (text or "").encode("utf-8").translate(LOWER).split()
    h = np.fromiter(map(xxh3_64_intdigest, words), np.uint64, len(words))
    if len(h) < 2:
        return _mix(h * M2)
    return np.unique(_mix(h[:-1] * M1 + (h[1:] ^ (h[1:] >> np.uint64(17))) * M2))


@lru_cache(maxsize=1)
def permutations() -> tuple[np.ndarray, np.ndarray]:
    """The first permutation, and windows over the second: row i holds the values of i under all shifts."""
    rng = np.random.default_rng(SEED)
    n, k = 1 << SPACE_BITS, BANDS * ROWS
    first = rng.permutation(n).astype(np.int32)
    second = rng.permutation(n).astype(np.uint32)
    return first, np.lib.stride_tricks.sliding_window_view(np.concatenate([second, second[:k]]), k)


def signature(shingles: np.ndarray) -> np.ndarray:
    """All coordinates: minima of the second permutation under each shift."""
    first, shifted = permutations()
    at = first[(shingles >> np.uint64(64 - SPACE_BITS)).astype(np.int64)]
    least = np.full(BANDS * ROWS, np.uint32(0xFFFFFFFF))
    for i in range(0, len(at), 256):
        np.minimum(least, shifted[at[i : i + 256]].min(axis=0), out=least)
    return least


def band_keys(sig: np.ndarray) -> np.ndarray:
    keys = np.arange(1, BANDS + 1, dtype=np.uint64) * M1
    for column in sig.reshape(BANDS, ROWS).T.astype(np.uint64):
        keys = _mix(keys * M2 + column)
    return keys.view(np.int64)


def class_of(shingles: np.ndarray) -> int | None:
    """64 bits of a digest of the set; none for an empty one."""
    return int.from_bytes(hashlib.blake2b(shingles.tobytes(), digest_size=8).digest(), "little", signed=True) if len(shingles) else None


def signatures(docs: DataFrame) -> DataFrame:
    """(doc_id, n_shingles, class: of equal sets, null if empty; bands)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in small_batches(batches):
            counts, classes, bands = [], [], []
            for text in batch.column("text"):
                s = shingle_set(text.as_py())
                counts.append(len(s))
                classes.append(class_of(s))
                bands.append(band_keys(signature(s)) if len(s) else [])
            arrays = [batch.column("doc_id"), pa.array(counts, pa.int64()), pa.array(classes, pa.int64()), pa.array(bands, pa.list_(pa.int64()))]
            yield pa.RecordBatch.from_arrays(arrays, ["doc_id", "n_shingles", "class", "bands"])

    return docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), "text").mapInArrow(run, "doc_id bigint, n_shingles bigint, class bigint, bands array<bigint>")


def full_sets(docs: DataFrame, ids: DataFrame) -> DataFrame:
    """(id, least, shingles: packed set) of the classes (id, least: a doc_id that has it); a bounded filter spares the other documents the shuffle."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in small_batches(batches):
            found = []
            for i, least, text in zip(batch.column("id"), batch.column("least"), batch.column("text"), strict=True):
                s = shingle_set(text.as_py())
                if class_of(s) == i.as_py():  # another text of that doc_id is of another class
                    found.append((i.as_py(), least.as_py(), s.tobytes()))
            columns = list(zip(*found, strict=True)) or [[], [], []]
            yield pa.RecordBatch.from_arrays([pa.array(columns[0], pa.int64()), pa.array(columns[1], pa.int64()), pa.array(columns[2], pa.binary())], ["id", "least", "shingles"])

    rows = docs.select(F.col("doc_id").cast("bigint").alias("least"), "text")
    rows = bloom.Filter(ids, "least").possible(rows, "least").join(ids, "least")
    return rows.select("id", "least", "text").mapInArrow(run, "id bigint, least bigint, shingles binary").dropDuplicates(["id"])


def compare(pairs: DataFrame, sets: DataFrame) -> DataFrame:
    """(a, b, least_a, least_b, shared, united) of each pair (a, b) of classes, on full sets."""
    carried = ["a", "b", "least_a", "least_b"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in small_batches(batches):
            shared, united = [], []
            for x, y in zip(batch.column("x"), batch.column("y"), strict=True):
                p, q = (np.frombuffer(v.as_buffer(), np.uint64) for v in (x, y))
                if len(p) > len(q):
                    p, q = q, p
                both = int((q[np.minimum(np.searchsorted(q, p), len(q) - 1)] == p).sum()) if len(p) else 0
                shared.append(both)
                united.append(len(p) + len(q) - both)
            yield pa.RecordBatch.from_arrays([*(batch.column(c) for c in carried), pa.array(shared, pa.int64()), pa.array(united, pa.int64())], [*carried, "shared", "united"])

    rows = pairs
    for side, name in (("a", "x"), ("b", "y")):
        rows = rows.join(sets.select(F.col("id").alias(side), F.col("least").alias(f"least_{side}"), F.col("shingles").alias(name)), side)
    return rows.select(*carried, "x", "y").mapInArrow(run, ", ".join(f"{c} bigint" for c in [*carried, "shared", "united"]))


def _fit(n: str, m: str):
    """Sizes between which a similarity of 0.8 is possible."""
    return F.least(n, m) * UNITED >= F.greatest(n, m) * SHARED


def _pairs(rows: DataFrame) -> DataFrame:
    return rows.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct()


def spread(rows: DataFrame, by_key: DataFrame) -> DataFrame:
    """rows (key, id, members, ...) joined with by_key (key, members, ...), which has one row for each key: rows of a large bucket meet copies of it in many tasks."""
    hot = lambda then: F.when(F.col("members") > HOT, then).otherwise(0)
    copies = by_key.withColumn("salt", F.explode(F.sequence(F.lit(0), hot(SALTS - 1)))).drop("members")
    return rows.withColumn("salt", hot(F.pmod(F.xxhash64("id"), F.lit(SALTS))).cast("int")).join(copies, ["key", "salt"]).drop("salt")


def prefix_pairs(rows: DataFrame, sets: DataFrame, tmp: Scratch) -> DataFrame:
    """Pairs (a, b) of rows (id, n, root) of different roots that can have a similarity of 0.8: exact prefix and position filtering.

    With shingles ordered from the rarest, two such sets share one of the first n - ceil(0.8 n) + 1 of either. Texts that have only a
    common passage in common do not: its shingles are frequent and come last. Where the first shingle that two sets share stands at places i
    and j, they can share no more than 1 + min(n - i, m - j), which must reach the overlap that the similarity asks for.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in small_batches(batches):
            lists = [np.frombuffer(v.as_buffer(), np.int64) for v in batch.column("shingles")]
            yield pa.RecordBatch.from_arrays([batch.column("id"), pa.array(lists, pa.list_(pa.int64()))], ["id", "s"])

    ids = rows.select("id")
    whole = sets.join(ids, "id", "left_semi").mapInArrow(run, "id bigint, s array<bigint>").select("id", F.explode("s").alias("s"))
    whole = tmp.keep(whole, "open-shingles")
    counted = whole.join(whole.groupBy("s").agg(F.count("*").alias("c")), "s")
    first = F.col("n") - F.ceil(F.col("n") * SHARED / UNITED) + 1
    ordered = counted.groupBy("id").agg(F.sort_array(F.collect_list(F.struct("c", "s"))).alias("o")).join(rows, "id")
    prefix = tmp.keep(ordered.select("id", "n", "root", F.posexplode(F.slice("o.s", F.lit(1), first.cast("int"))).alias("i", "s")), "prefixes")
    other = prefix.select("s", *(F.col(c).alias(f"{c}2") for c in ("id", "n", "root", "i")))
    enough = F.least(F.col("n") - F.col("i"), F.col("n2") - F.col("i2")) * (UNITED + SHARED) >= (F.col("n") + F.col("n2")) * SHARED  # places count from 0
    return prefix.join(other, "s").where((F.col("id") < F.col("id2")) & (F.col("root") != F.col("root2")) & enough).select(F.col("id").alias("a"), F.col("id2").alias("b"))


def class_roots(docs: DataFrame, classes: DataFrame, same: DataFrame, tmp: Scratch) -> DataFrame:
    """(node, root) of the doc_ids that belong together, root being the smallest. classes: (id, least, n, bands); same: links (a, b) that are known."""
    keys = classes.select("id", "least", "n", F.explode("bands").alias("key"))
    shared = keys.groupBy("key").agg(F.count("*").alias("members")).where("members > 1")
    members = tmp.keep(keys.join(shared, "key").select("key", "id", "least", "n", "members"), "buckets")
    # the centre of a group shares the most buckets with the most others: it leads
    centre = members.groupBy("id").agg(F.sum("members").alias("shares"))
    leads = members.join(centre, "id").groupBy("key").agg(F.max(F.struct("shares", "id", "n")).alias("lead"), F.max("members").alias("members"))
    led = spread(members, leads).where(_fit("n", "lead.n") & (F.col("id") != F.col("lead.id")))
    pairs = tmp.keep(_pairs(led.select(F.col("id").alias("a"), F.col("lead.id").alias("b"))), "pairs")
    sets = tmp.keep(full_sets(docs, members.select("id", "least").distinct()), "sets")
    tested = tmp.keep(compare(pairs, sets), "compared")
    linked = lambda t: t.where(F.col("shared") * UNITED >= F.col("united") * SHARED).select(F.col("least_a").alias("a"), F.col("least_b").alias("b"))
    links = same.unionByName(linked(tested))
    roots = connected(links, tmp)
    larger = members.where("members > 2")  # in smaller ones all is compared
    for turn in range(PIVOTS + 1):
        placed = larger.join(roots, larger["least"] == roots["node"], "left").select("key", "id", "n", "members", F.coalesce("root", "least").alias("root"))
        pivot = F.min(F.struct(F.xxhash64("id", F.lit(turn)).alias("h"), "id", "n", "root")).alias("pivot")
        mixed = placed.groupBy("key").agg(F.min("root").alias("r1"), F.max("root").alias("r2"), pivot, F.max("members").alias("members")).where("r1 < r2")
        open_ = tmp.keep(spread(placed, mixed.select("key", "members", "pivot")), "open-buckets")
        if open_.isEmpty():
            break
        if turn < PIVOTS:
            pairs = open_.where(_fit("n", "pivot.n") & (F.col("root") != F.col("pivot.root"))).select(F.col("id").alias("a"), F.col("pivot.id").alias("b"))
        else:  # whatever is left across components
            pairs = prefix_pairs(open_.select("id", "n", "root").distinct(), sets, tmp)
        pairs = tmp.keep(_pairs(pairs).join(tested.select("a", "b"), ["a", "b"], "left_anti"), "pairs")
        if not pairs.isEmpty():
            found = tmp.keep(compare(pairs, sets), "compared")
            tested = tested.unionByName(found)
            more = linked(found)
            if not more.isEmpty():
                links = links.unionByName(more)
                roots = connected(links, tmp)
    return roots


def near_duplicates(docs: DataFrame) -> DataFrame:
    """(doc_id, n_shingles, component_id, kept)."""
    with Scratch(docs.sparkSession, "near-dedup") as tmp:
        base = tmp.keep(signatures(docs), "signatures")
        named = base.where("class is not null and doc_id is not null")
        classes = named.groupBy(F.col("class").alias("id")).agg(F.min("doc_id").alias("least"), F.any_value("n_shingles").alias("n"), F.any_value("bands").alias("bands"))
        classes = tmp.keep(classes, "classes")
        several = named.groupBy("doc_id").agg(F.min("class").alias("c1"), F.max("class").alias("c2")).where("c1 < c2").select("doc_id")
        texts = named.join(several, "doc_id", "left_semi").select("doc_id", F.col("class").alias("id")).distinct().join(classes.select("id", "least"), "id")
        same = texts.select(F.col("doc_id").alias("a"), F.col("least").alias("b"))
        roots = class_roots(docs, classes, tmp.keep(same, "same"), tmp)
        classes = classes.join(roots, classes["least"] == roots["node"], "left").select(F.col("id").alias("class"), F.coalesce("root", "least").alias("root"))
        rows = base.select("doc_id", "n_shingles", "class").join(classes, "class", "left")
        component = F.when(F.col("doc_id").isNotNull(), F.coalesce("root", "doc_id"))
        kept = F.coalesce(F.col("doc_id") == component, F.lit(True))
        return materialise(rows.select("doc_id", "n_shingles", component.alias("component_id"), kept.alias("kept")), "near-duplicates")


def drop_near_duplicates(docs: DataFrame) -> DataFrame:
    """The documents that are kept, one row of each, with all their columns. Only documents that the filters cannot clear are moved."""
    found = near_duplicates(docs).where("doc_id is not null")
    counted = found.groupBy("doc_id").agg(F.count("*").alias("n"), F.max("kept").alias("kept"))
    gone = materialise(counted.where("n > 1 OR NOT kept").select("doc_id", (F.col("n") > 1).alias("again"), "kept"), "not-single")
    key = F.col("doc_id").cast("bigint")
    once = bloom.without(docs, gone.select("doc_id"), key, "doc_id")
    again = gone.where("again AND kept").select(F.col("doc_id").alias("__again"))
    if again.isEmpty():
        return once
    rows = bloom.Filter(again, "__again").possible(docs, key).join(again, key == F.col("__again"))
    row, order = F.struct(*(F.col(f"`{c}`") for c in docs.columns)), F.struct("text", F.xxhash64(*(F.col(f"`{c}`") for c in docs.columns)))
    return once.unionByName(rows.groupBy("__again").agg(F.min_by(row, order).alias("row")).select("row.*"))
