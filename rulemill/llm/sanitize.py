"""Personal data: pattern matches, and terms that give protected entities away.

Base spans are emails, IPv4 addresses, card numbers and phone numbers. Their patterns are written so that every match attempt
is bounded by its run of characters (possessive repeats, no second start inside a run), which keeps the cost linear in long texts.
Matched values are the protected entities. The corpus then says which terms reveal them: an entity's contexts are the
distinct CONTEXT characters on either side of its spans, and for a term t near an entity e

    PMI(t; e) = log(joint * blocks / (count(t) * contexts(e))),   IC(e) = log(blocks / contexts(e))

where count(t) is over the distinct texts of the corpus and `blocks` is their length in contexts, so that copies change nothing. PMI / IC is the disclosed share of what there
is to know of the entity: from REMOVE on a term is removed, from GENERALISE on it is replaced by its class. An entity's own
estimates need at least SUPPORT distinct contexts. Entities below that are pooled by kind: e is then any such entity of the kind, and
PRIOR occurrences at the kind's average rate are added to each term's counts, so that a single sentence (and its copies) proves little.
A term is a run of letters and digits with a letter in it, of three characters at least. Secrets (runs of hexadecimal digits, 32 at least,
with digits and letters) are spans of their own; they hide whole and their contexts are not estimated.

No text is stored or moved on the way: the corpus is scanned for contexts, for the counts of candidate terms, for the texts that hold a
flagged term, and for the result; only texts that may hold a flagged term (by a Bloom filter of bounded size) are shuffled.

Defined results: a null text is an empty one and has no spans; overlapping secrets and term spans give way to base spans; repeated rows each get a row;
an empty table gives no rows; extra columns are ignored by find_personal_data and carried by sanitise. The control characters U+0001 and
U+0002 need no care, since positions are sums of lengths of pieces and matches. Positions of many matches are summed in two levels of
STRIDE, so a very long text costs no square of its matches.
"""

from __future__ import annotations

from math import log

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from rulemill.llm import bloom
from rulemill.llm.common import Scratch, materialise

#: Base kinds in the order of the contract. `near` is a cheap test that a text can hold a match.
PATTERNS = {
    "email": r"(?:\G|(?<![A-Za-z0-9._%+-]))[A-Za-z0-9._%+-]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++",
    "ip": r"(?:\G|(?<![0-9]))[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++",
    "card": r"(?<![0-9])(?<![0-9][ -])[0-9](?:[ -]?[0-9]){12,18}+(?![ -]?[0-9])",
    "phone": r"\+[0-9][ ().0-9-]+[0-9]",
}
SECRET = r"(?<![0-9A-Za-z])[0-9A-Fa-f]{32,}+(?![0-9A-Za-z])"
NEAR = {"email": "contains(t, '@')", "ip": r"t RLIKE '[0-9]\\.[0-9]'", "card": "t RLIKE '[0-9][ -]?[0-9][ -]?[0-9][ -]?[0-9][ -]?[0-9][ -]?[0-9]'", "phone": "contains(t, '+')"}
CONTEXT, SUPPORT, PRIOR = 80, 3, 4
REMOVE, GENERALISE = 0.9, 0.75
#: What separates words, and what a term must have.
WORD, TERM = r"[^\p{L}\p{N}]+", r"\p{L}"
STRIDE = 256
#: Parts among which the contexts of one entity are spread in a join.
SALTS = 32
SPAN = "array<struct<kind:string,s:int,e:int,v:string>>"


def _located(kind: str, text: str, pattern: str) -> str:
    """SQL of the spans of all matches, in order: starts are running sums of the lengths of the pieces between them, first by STRIDE matches, then within."""
    zipped = f"arrays_zip(transform(split({text}, {pattern}, -1), x -> char_length(x)), regexp_extract_all({text}, {pattern}, 0))"
    cut = f"transform(sequence(0, int((size(zs) - 1) div {STRIDE})), c -> slice(zs, c * {STRIDE} + 1, {STRIDE}))"
    lengths = "transform(cs, c -> aggregate(c, 0, (a, z) -> a + z.`0` + coalesce(char_length(z.`1`), 0)))"
    starts = "aggregate(ls, array(0), (a, l) -> concat(a, array(element_at(a, -1) + l)))"
    step = (
        "(acc, z) -> if(z.`1` is null, acc, named_struct('at', acc.at + z.`0` + char_length(z.`1`), 'out', "
        f"concat(acc.out, array(named_struct('kind', '{kind}', 's', acc.at + z.`0`, 'e', acc.at + z.`0` + char_length(z.`1`), 'v', z.`1`)))))"
    )
    found = f"flatten(transform(cs, (c, i) -> aggregate(c, named_struct('at', starts[i], 'out', cast(array() as {SPAN})), {step}, acc -> acc.out)))"
    return _let(zipped, "zs", _let(cut, "cs", _let(_let(lengths, "ls", starts), "starts", found)))


def _let(value: str, name: str, body: str) -> str:
    """SQL of body, in which name stands for value, computed once."""
    return f"transform(array({value}), {name} -> {body})[0]"


def _literal(pattern: str) -> str:
    return "'" + pattern.replace("\\", "\\\\").replace("'", "\\'") + "'"


def _digits(v: str) -> str:
    return f"regexp_replace({v}, '[^0-9]', '')"


#: Luhn: digits from the right, every second doubled (a doubled digit above 9 loses 9), sum divisible by ten.
LUHN = "aggregate(split(reverse({d}), ''), named_struct('n', 0, 'odd', 0), (a, c) -> named_struct('n', a.n + if(a.odd = 1, ascii(c) * 2 - 96 - if(ascii(c) > 52, 9, 0), ascii(c) - 48), 'odd', 1 - a.odd), a -> a.n % 10 = 0)"
VALID = {
    "email": "true",
    "ip": "forall(split(x.v, '[.]'), p -> char_length(ltrim('0', p)) <= 3 and coalesce(try_cast(p as decimal(38,0)), 0) <= 255)",
    "card": LUHN.format(d=_digits("x.v")),
    "phone": f"char_length({_digits('x.v')}) between 9 and 15",
}


def base_spans() -> Column:
    """Array of (kind, s, e, v) of the column t, by kind, then start."""
    found = [f"if({NEAR[k]}, filter({_located(k, 't', _literal(p))}, x -> {VALID[k]}), cast(array() as {SPAN}))" for k, p in PATTERNS.items()]
    return F.expr(f"concat({', '.join(found)})")


def secret_spans() -> str:
    """SQL of the secrets of the column t."""
    valid = "x.v RLIKE '[0-9]' AND x.v RLIKE '[A-Fa-f]'"
    return f"if(t RLIKE '[0-9A-Fa-f]{{32}}', filter({_located('secret', 't', _literal(SECRET))}, x -> {valid}), cast(array() as {SPAN}))"


def joined(spans: str) -> str:
    return f"array_join(transform({spans}, x -> concat_ws(':', x.kind, x.s, x.e)), ',')"


def text_key() -> Column:
    return F.xxhash64("text")


def row_key() -> Column:
    return F.xxhash64("doc_id", "text")


def evidence(docs: DataFrame) -> DataFrame:
    """(h: hash of the text, n_terms, contexts: of each base span, its entity and the text around it) of each row."""
    rows = docs.select(text_key().alias("h"), F.coalesce("text", F.lit("")).alias("t")).withColumn("spans", base_spans())
    around = (
        f"transform(spans, x -> named_struct('entity', concat(x.kind, ' ', if(x.kind = 'email', lower(x.v), {_digits('x.v')})), "
        f"'around', concat(substring(t, greatest(1, x.s - {CONTEXT} + 1), least(x.s, {CONTEXT})), ' | ', substring(t, x.e + 1, {CONTEXT}))))"
    )
    spaces = F.char_length("t") - F.char_length(F.replace("t", F.lit(" "), F.lit(""))) + 1
    contexts = F.expr(f"if(size(spans) = 0, cast(array() as array<struct<entity:string,around:string>>), {around})")
    return rows.select("h", spaces.cast("bigint").alias("n_terms"), contexts.alias("contexts"))


def entity_contexts(found: DataFrame, tmp: Scratch) -> DataFrame:
    """(entity, around, contexts: their number, prior): distinct contexts of entities; those in fewer than SUPPORT are one entity for each kind."""
    contexts = found.select(F.explode("contexts").alias("c")).select("c.entity", "c.around", F.xxhash64("c.around").alias("h")).dropDuplicates(["entity", "h"])
    contexts = tmp.keep(contexts.withColumn("salt", F.pmod("h", F.lit(SALTS))), "contexts")
    counts = contexts.groupBy("entity").agg(F.count("*").alias("n")).withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1)).cast("array<bigint>")))
    counted = contexts.join(counts, ["entity", "salt"])
    known = F.col("n") >= SUPPORT
    merged = counted.select(F.when(known, F.col("entity")).otherwise(F.substring_index("entity", " ", 1)).alias("entity"), "around", "h", F.when(known, F.col("n")).alias("n")).dropDuplicates(["entity", "h"])
    merged = tmp.keep(merged, "entities")
    pools = {r["entity"]: r["count"] for r in merged.where("n is null").groupBy("entity").count().collect()}  # a row for each kind
    pooled = F.coalesce(*(F.when(F.col("entity") == kind, n) for kind, n in pools.items()), F.lit(0)).cast("bigint")
    return merged.select("entity", "around", F.coalesce("n", pooled).alias("contexts"), F.when(F.col("n").isNull(), PRIOR).otherwise(0).alias("prior"))


def disclosure(joint: Column, total: Column, contexts: Column, prior: Column, blocks: float) -> Column:
    """PMI / IC, with `prior` occurrences at the average rate."""
    seen = joint + prior * contexts / blocks
    return F.log(seen * blocks / ((F.greatest(total, joint) + prior) * contexts)) / F.greatest(F.log(F.lit(blocks) / contexts), F.lit(log(2.0)))


def term_totals(docs: DataFrame, found: DataFrame, terms: DataFrame) -> DataFrame:
    """(term, total): occurrences of the given terms in the distinct texts. Copies are counted with the others of their text and divided by their number."""
    seen = bloom.Filter(terms, "term")
    copies = found.groupBy("h").agg(F.count("*").alias("copies")).where("copies > 1")
    repeated = bloom.Filter(copies, "h")
    texts = docs.select(text_key().alias("h"), F.coalesce("text", F.lit("")).alias("t"))
    words = lambda rows: seen.possible(rows.select("h", F.explode(F.split(F.lower("t"), WORD)).alias("term")), "term")
    once = words(repeated.absent(texts, "h")).groupBy("term").agg(F.count("*").alias("n"))
    more = words(repeated.possible(texts, "h")).groupBy("h", "term").agg(F.count("*").alias("n")).join(copies, "h", "left")
    more = more.select("term", (F.col("n") / F.coalesce("copies", F.lit(1))).cast("bigint").alias("n"))
    return once.unionByName(more).groupBy("term").agg(F.sum("n").alias("total"))


def revealing_terms(docs: DataFrame) -> DataFrame:
    """(term, action) of the terms whose disclosure of some entity passes a threshold."""
    with Scratch(docs.sparkSession, "disclosure") as tmp:
        found = tmp.keep(evidence(docs), "evidence")
        length = found.groupBy("h").agg(F.max("n_terms").alias("n_terms")).agg(F.sum("n_terms")).first()[0] or 0
        blocks = max(2.0, length / (2 * CONTEXT / 6))
        # the first and last piece may be cut words
        terms = F.array_distinct(F.filter(F.split(F.lower("around"), WORD), lambda x: (F.char_length(x) >= 3) & x.rlike(TERM)))
        each = entity_contexts(found, tmp).select("entity", "contexts", "prior", F.explode(terms).alias("term"))
        joint = each.groupBy("entity", "term").agg(F.count("*").alias("joint"), F.max("contexts").alias("contexts"), F.max("prior").alias("prior"))
        joint = joint.where(f"prior > 0 OR joint >= {SUPPORT}")
        share = lambda total: disclosure(F.col("joint"), F.col(total), F.col("contexts"), F.col("prior"), blocks)
        pairs = tmp.keep(joint.where(share("joint") >= GENERALISE), "pairs")  # a term is in the corpus as often as near the entity, at least
        counts = term_totals(docs, found, pairs.select("term").distinct())
        scored = pairs.join(counts, "term").groupBy("term").agg(F.max(share("total")).alias("disclosure")).where(F.col("disclosure") >= GENERALISE)
        return materialise(scored.select("term", F.when(F.col("disclosure") >= REMOVE, "removed").otherwise("generalised").alias("action")), "revealing-terms")


def flagged_rows(docs: DataFrame, terms: DataFrame) -> DataFrame:
    """(k: row_key, removed, generalised: sorted terms of that text)."""
    words = docs.select(row_key().alias("k"), F.explode(F.array_distinct(F.split(F.lower(F.coalesce("text", F.lit(""))), WORD))).alias("term"))
    held = bloom.Filter(terms, "term").possible(words, "term").join(terms, "term")
    lists = [F.sort_array(F.collect_set(F.when(F.col("action") == a, F.col("term")))).alias(a) for a in ("removed", "generalised")]
    return held.groupBy("k").agg(*lists)


def marked(docs: DataFrame) -> DataFrame:
    """docs as a struct `row`, its text t (null: empty), spans (base) and more (secrets and revealing terms, none of which overlaps a base span)."""
    rows = docs.select(F.struct(*(F.col(f"`{c}`") for c in docs.columns)).alias("row"), row_key().alias("k"), F.coalesce("text", F.lit("")).alias("t"))
    terms = revealing_terms(docs)
    flagged = materialise(flagged_rows(docs, terms), "flagged")
    seen = bloom.Filter(flagged, "k")
    none = F.array().cast("array<string>")
    clear = seen.absent(rows, "k").withColumns({"removed": none, "generalised": none})
    held = seen.possible(rows, "k").join(flagged.withColumnRenamed("k", "flagged_k"), F.col("k") == F.col("flagged_k"), "left").drop("flagged_k")
    rows = clear.unionByName(held.withColumns({a: F.coalesce(a, none) for a in ("removed", "generalised")}))
    for a in ("removed", "generalised"):
        pattern = F.concat(F.lit(r"(?iu)(?<![\p{L}\p{N}])(?:"), F.array_join(a, "|"), F.lit(r")(?![\p{L}\p{N}])"))
        rows = rows.withColumn(f"p_{a}", F.when(F.size(a) > 0, pattern))
    listed = [f"if(p_{a} is null, cast(array() as {SPAN}), {_located(f'term_{a}', 't', f'p_{a}')})" for a in ("removed", "generalised")]
    rows = rows.select("row", "t", base_spans().alias("spans"), F.expr(f"concat({secret_spans()}, {', '.join(listed)})").alias("more"))
    return rows.withColumn("more", F.expr("if(size(more) = 0, more, filter(more, m -> not exists(spans, x -> m.s < x.e and x.s < m.e)))"))


def find_personal_data(docs: DataFrame) -> DataFrame:
    """(doc_id, n_email, n_ip, n_card, n_phone, base_sha256, spans, n_spans)."""
    rows = marked(docs.select("doc_id", "text"))
    counts = [F.expr(f"cast(size(filter(spans, x -> x.kind = '{k}')) as bigint)").alias(f"n_{k}") for k in PATTERNS]
    every, n = F.expr(joined("concat(spans, more)")).alias("spans"), F.expr("cast(size(spans) + size(more) as bigint)").alias("n_spans")
    return rows.select("row.doc_id", *counts, F.expr(f"sha2(cast({joined('spans')} as binary), 256)").alias("base_sha256"), every, n)


def sanitise(docs: DataFrame) -> DataFrame:
    """docs with every span replaced in text: base spans, secrets and removed terms by their kind, generalised terms by a word class."""
    label = "CASE x.kind WHEN 'term_removed' THEN '[TERM]' WHEN 'term_generalised' THEN if(rlike(x.v, '^\\\\p{Lu}'), '[NAME]', '[WORD]') ELSE concat('[', upper(x.kind), ']') END"
    ordered = "array_sort(transform(concat(spans, more), x -> named_struct('s', x.s, 'e', x.e, 'label', " + label + ")))"
    # kinds may overlap (a card number within a phone number): the first span wins, later text starts after the furthest end
    built = (
        f"aggregate({ordered}, named_struct('at', 0, 'out', cast(array() as array<string>)), (a, x) -> if(x.s < a.at, named_struct('at', greatest(a.at, x.e), 'out', a.out), "
        "named_struct('at', x.e, 'out', concat(a.out, array(substring(t, a.at + 1, x.s - a.at), x.label)))), a -> concat(array_join(a.out, ''), substring(t, a.at + 1)))"
    )
    text = F.expr(f"if(size(spans) + size(more) = 0, row.text, {built})")
    return marked(docs).select(*(text.alias("text") if c == "text" else F.col(f"row.`{c}`") for c in docs.columns))
