"""Quality rules under weak supervision.

Rules vote good (1), bad (-1) or abstain (0) on each text. Expectation-maximisation over the counts of vote patterns
(at most 3 ** 10 of them for ten rules, whatever the corpus) estimates how accurate each rule is on good and on bad texts, and the share of good ones, without labels, from the texts that pass the base limits; a
text stays if the base limits hold and its posterior probability of being good is at least one half. So one strict rule
cannot reject what the accurate ones approve. All features are column expressions within one row: no shuffle but
that of the pattern counts.

Windows are compared by 64-bit hashes within one text; a chance match has a probability below 1e-9 for texts of 100,000 words.

Defined results: a null or blank text has no words, fails the base limits and is not kept; repeated rows each get a verdict; an empty
table gives no rows; extra columns are ignored by quality_verdicts and carried by keep_good.
"""

from __future__ import annotations

from math import log

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from rulemill.llm import bloom
from rulemill.llm.common import SPACE, Scratch, materialise

#: ASCII punctuation; a word of nothing else is bare.
BARE = r"[\x21-\x2F\x3A-\x40\x5B-\x60\x7B-\x7E]"
#: The window of the base limits, in words, and the limits.
WINDOW, MIN_WORDS, MAX_REPEAT_PERCENT = 5, 10, 20
ROUNDS = 12
#: Starting share of good texts, starting chance of a good and a bad vote on good texts and on bad texts, and the least chance of any vote.
START_SHARE, START, LEAST = 0.8, {"good": (0.85, 0.05), "bad": (0.5, 0.3)}, 0.001


def word_array(text: Column) -> Column:
    trimmed = F.btrim(F.coalesce(text, F.lit("")), F.lit(" \t\n\x0b\x0c\r"))
    return F.when(trimmed == "", F.array().cast("array<string>")).otherwise(F.split(trimmed, SPACE + "+"))


def repeat_words(words: str) -> Column:
    """Words that lie in a 5-word window found twice or more; `words` names an array column.

    Hashes of windows are sorted with their places, equal neighbours mark repeated windows, and the covered words are the
    sum of the steps between marked places, five at most. Texts without a repeated window skip the sort.
    """
    hashes = f"transform(sequence(0, size({words}) - {WINDOW}), i -> xxhash64({', '.join(f'{words}[i + {k}]' for k in range(WINDOW))}))"
    ordered = "array_sort(transform(h, (x, i) -> named_struct('h', x, 'i', i)))"
    marked = "filter(s, (x, j) -> (j > 0 and s[j - 1].h = x.h) or (j < size(s) - 1 and s[j + 1].h = x.h))"
    places = f"array_sort(transform({marked}, x -> x.i))"
    covered = f"aggregate(transform(p, (x, j) -> if(j = 0, {WINDOW}, least({WINDOW}, x - p[j - 1]))), 0L, (a, b) -> a + b)"
    counted = f"transform(array({ordered}), s -> transform(array({places}), p -> {covered})[0])[0]"
    return F.expr(f"if(size({words}) < {WINDOW}, 0L, transform(array({hashes}), h -> if(size(array_distinct(h)) = size(h), 0L, {counted}))[0])")


def features(docs: DataFrame, carry: list[Column | str]) -> DataFrame:
    """`carry` and the feature columns of each text."""
    rows = docs.select(*carry, F.coalesce("text", F.lit("")).alias("t")).withColumn("w", word_array(F.col("t")))
    t = F.col("t")
    chars = F.char_length(t)
    spaces = chars - F.char_length(F.regexp_replace(t, SPACE, ""))
    lines = F.filter(F.split(t, "\n"), lambda x: x.rlike(r"[^ \t-\r]"))
    names = [c for c in rows.columns if c not in ("t", "w")]
    rows = rows.select(
        *names,
        F.size("w").cast("bigint").alias("n_words"),
        (chars - spaces).cast("bigint").alias("word_chars"),
        (chars - F.char_length(F.regexp_replace(t, r"[#*$%&|<>]", ""))).cast("bigint").alias("n_symbols"),
        F.size(lines).cast("bigint").alias("n_lines"),
        F.size(F.array_distinct(lines)).cast("bigint").alias("n_distinct_lines"),
        repeat_words("w").alias("n_repeat_words"),
        F.size(F.array_distinct("w")).cast("bigint").alias("n_distinct_words"),
        F.size(F.filter("w", lambda x: F.char_length(x) <= 3)).cast("bigint").alias("n_short_words"),
        (chars - F.char_length(F.regexp_replace(t, "[A-Z]", ""))).cast("bigint").alias("n_capitals"),
        (chars - F.char_length(F.replace(t, F.lit("!"), F.lit("")))).cast("bigint").alias("n_shouts"),
        F.size(F.filter("w", lambda x: x.rlike(f"^{BARE}+$"))).cast("bigint").alias("n_bare_words"),
        F.expr("cast(size(filter(w, (x, i) -> i > 0 and w[i - 1] = x)) as bigint)").alias("n_doubled_words"),
    )
    return rows.withColumn("n_dup_lines", F.col("n_lines") - F.col("n_distinct_lines")).drop("n_distinct_lines")


def _vote(good: str, bad: str) -> str:
    return f"CASE WHEN {bad} THEN -1 WHEN {good} THEN 1 ELSE 0 END"


#: Rule name and its vote, as SQL over the feature columns. Whole numbers only, so that every engine votes alike.
RULES: dict[str, str] = {
    "symbols": _vote("50 * n_symbols <= n_words", "10 * n_symbols > n_words"),
    "lines": _vote("n_dup_lines = 0", "2 * n_dup_lines > n_lines"),
    "repeats": _vote("50 * n_repeat_words <= n_words", "100 * n_repeat_words > 15 * n_words"),
    "word_length": _vote("word_chars BETWEEN 3 * n_words AND 9 * n_words", "word_chars < 2 * n_words OR word_chars > 14 * n_words"),
    "short_words": _vote("5 * n_short_words >= n_words", "20 * n_short_words < n_words"),
    "capitals": _vote("10 * n_capitals <= word_chars", "3 * n_capitals > word_chars"),
    "shouts": _vote("50 * n_shouts <= n_words", "10 * n_shouts > n_words"),
    "bare_words": _vote("50 * n_bare_words <= n_words", "10 * n_bare_words > n_words"),
    "doubled_words": _vote("50 * n_doubled_words <= n_words", "5 * n_doubled_words > n_words"),
    "variety": _vote("2 * n_distinct_words >= n_words", "n_words BETWEEN 20 AND 1000 AND 4 * n_distinct_words < n_words"),
}
BASE_FAILED = f"(n_words < {MIN_WORDS} OR 100 * n_repeat_words > {MAX_REPEAT_PERCENT} * n_words)"


#: Names of the estimates: of each rule, the chance of a good (p) and a bad (n) vote on good (g) and bad (b) texts.
ESTIMATES = [f"{rule}_{y}{v}" for rule in RULES for y in "gb" for v in "pn"]


def starting() -> dict[str, float]:
    first = {"gp": START["good"][0], "gn": START["good"][1], "bp": START["bad"][0], "bn": START["bad"][1]}
    return {"share": START_SHARE} | {e: first[e[-2:]] for e in ESTIMATES}


def posterior_sql(value) -> str:
    """SQL of the probability that a text is good; value gives the SQL of an estimate by its name."""
    score = f"ln({value('share')} / (1 - {value('share')}))"
    for r in RULES:
        gp, gn, bp, bn = (value(f"{r}_{x}") for x in ("gp", "gn", "bp", "bn"))
        score += f" + CASE vote_{r} WHEN 1 THEN ln({gp} / {bp}) WHEN -1 THEN ln({gn} / {bn}) ELSE ln(greatest({LEAST}, 1 - {gp} - {gn}) / greatest({LEAST}, 1 - {bp} - {bn})) END"
    return f"1.0 / (1.0 + exp(-({score})))"


def update_sql() -> dict[str, str]:
    """SQL of the next estimates over patterns with a count n and a posterior p."""
    clip = lambda x: f"round(least({1 - LEAST}, greatest({LEAST}, {x})), 9)"
    found = {"share": clip("sum(p * n) / sum(n)")}
    for e in ESTIMATES:
        weight = "p * n" if e[-2] == "g" else "(1 - p) * n"
        found[e] = clip(f"sum(CASE WHEN vote_{e[:-3]} = {1 if e[-1] == 'p' else -1} THEN {weight} ELSE 0.0 END) / sum({weight})")
    return found


def estimate(votes: DataFrame, rounds: int = ROUNDS) -> dict[str, float]:
    """Estimates by name, by expectation-maximisation on the counts of vote patterns.

    A round gives each pattern its posterior and adds up the good and the bad weight of each rule's votes, three rows for each rule; the estimates are their
    shares. What votes weigh comes as one array, so all rounds run the same compiled code.
    """
    names = list(RULES)
    with Scratch(votes.sparkSession, "vote-patterns") as tmp:
        cast = F.array(*(F.col(f"vote_{r}").cast("int") for r in names)).alias("votes")
        patterns = tmp.keep(votes.groupBy(cast).agg(F.count("*").alias("n")), "counts")
        now = starting()
        for _ in range(rounds):
            known = F.array(F.lit(log(now["share"] / (1 - now["share"]))), *(F.lit(x) for r in names for x in _weights(now, r)))
            score = F.expr("aggregate(transform(votes, (v, i) -> w[3 * i + v + 2]), w[0], (a, b) -> a + b)")
            step = patterns.withColumn("w", known).select("votes", "n", (1.0 / (1.0 + F.exp(-score))).alias("p"))
            each = step.select((F.col("p") * F.col("n")).alias("good"), ((1 - F.col("p")) * F.col("n")).alias("bad"), F.posexplode("votes").alias("rule", "vote"))
            sums = {(names[r["rule"]], r["vote"]): (r["good"], r["bad"]) for r in each.groupBy("rule", "vote").agg(F.sum("good").alias("good"), F.sum("bad").alias("bad")).collect()}
            if not sums:
                break
            good, bad = (sum(sums.get((names[0], v), (0.0, 0.0))[y] for v in (-1, 0, 1)) for y in (0, 1))
            now["share"] = _clipped(good / (good + bad))
            for e in ESTIMATES:
                y, vote = int(e[-2] == "b"), 1 if e[-1] == "p" else -1
                if weight := (good, bad)[y]:
                    now[e] = _clipped(sums.get((e[:-3], vote), (0.0, 0.0))[y] / weight)
    return now


def _clipped(x: float) -> float:
    return round(min(1 - LEAST, max(LEAST, x)), 9)


def _weights(now: dict[str, float], rule: str) -> tuple[float, float, float]:
    """What a bad vote, none and a good vote of a rule add to the log-odds of a good text."""
    gp, gn, bp, bn = (now[f"{rule}_{x}"] for x in ("gp", "gn", "bp", "bn"))
    return log(gn / bn), log(max(LEAST, 1 - gp - gn) / max(LEAST, 1 - bp - bn)), log(gp / bp)


def judged(docs: DataFrame, carry: list[Column | str]) -> DataFrame:
    """`carry`, features, votes, base_failed, posterior and kept."""
    rows = features(docs, carry)
    rows = rows.withColumns({f"vote_{k}": F.expr(v).cast("tinyint") for k, v in RULES.items()}).withColumn("base_failed", F.expr(BASE_FAILED))
    rows = materialise(rows, "quality")
    found = estimate(rows.where("NOT base_failed"))
    rows = rows.withColumn("posterior", F.expr(posterior_sql(lambda e: f"{found[e]!r}D")))
    return rows.withColumn("kept", ~F.col("base_failed") & (F.col("posterior") >= 0.5))


def quality_verdicts(docs: DataFrame) -> DataFrame:
    """(doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed, kept, posterior)."""
    return judged(docs, ["doc_id"]).select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept", F.round("posterior", 6).alias("posterior"))


def keep_good(docs: DataFrame) -> DataFrame:
    """The documents that are kept, with all their columns. Verdicts are stored by a hash of the text; no text is stored or moved but those that may be rejected."""
    text = F.xxhash64("text")  # a verdict depends on the text alone
    rejected = materialise(judged(docs, [text.alias("k")]).where("NOT kept").select("k").distinct(), "rejected")
    return bloom.without(docs, rejected, text, "k")


def expected_sql() -> str:
    """DuckDB SQL of quality_verdicts: the same features, and the estimation unrolled round by round."""
    post = posterior_sql(lambda e: e)
    steps = [f"e0 AS (SELECT {', '.join(f'{v}::DOUBLE AS {k}' for k, v in starting().items())})"]
    for k in range(1, ROUNDS + 1):
        rates = ", ".join(f"coalesce({v}, max({name})) AS {name}" for name, v in update_sql().items())
        steps.append(f"e{k} AS MATERIALIZED (SELECT {rates} FROM (SELECT *, {post} AS p FROM patterns, e{k - 1}))")
    votes = ", ".join(f"({v})::INT AS vote_{k}" for k, v in RULES.items())
    return rf"""
WITH w AS (
  SELECT row_number() OVER () AS k, doc_id, coalesce(text, '') AS t, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') AS w FROM documents
), l AS (
  SELECT *, list_filter(string_split(t, chr(10)), lambda x: regexp_matches(x, '[^\x20\x09-\x0D]')) AS lines,
         CASE WHEN len(w) >= {WINDOW} THEN list_transform(range(1, len(w) - {WINDOW} + 2), lambda i: array_to_string(w[i : i + {WINDOW - 1}], ' ')) ELSE [] END AS win
  FROM w
), g AS (
  SELECT k, i, count(*) OVER (PARTITION BY k, x) AS c FROM (SELECT k, unnest(win) AS x, generate_subscripts(win, 1) AS i FROM l)
), r AS (
  SELECT k, count(DISTINCT i + o)::BIGINT AS n_repeat_words FROM g, range({WINDOW}) q(o) WHERE c > 1 GROUP BY 1
), f AS (
  SELECT doc_id, len(w)::BIGINT AS n_words, length(array_to_string(w, ''))::BIGINT AS word_chars,
         (length(t) - length(regexp_replace(t, '[#*$%&|<>]', '', 'g')))::BIGINT AS n_symbols, len(lines)::BIGINT AS n_lines,
         (len(lines) - len(list_distinct(lines)))::BIGINT AS n_dup_lines, coalesce(n_repeat_words, 0) AS n_repeat_words,
         len(list_distinct(w))::BIGINT AS n_distinct_words, len(list_filter(w, lambda x: length(x) <= 3))::BIGINT AS n_short_words, (length(t) - length(regexp_replace(t, '[A-Z]', '', 'g')))::BIGINT AS n_capitals,
         (length(t) - length(replace(t, '!', '')))::BIGINT AS n_shouts, len(list_filter(w, lambda x: regexp_full_match(x, '{BARE}+')))::BIGINT AS n_bare_words,
         len(list_filter(range(2, len(w) + 1), lambda i: w[i] = w[i - 1]))::BIGINT AS n_doubled_words
  FROM l LEFT JOIN r USING (k)
), v AS (
  SELECT *, {votes}, {BASE_FAILED} AS base_failed FROM f
), patterns AS (
  SELECT {', '.join(f'vote_{r}' for r in RULES)}, count(*) AS n FROM v WHERE NOT base_failed GROUP BY ALL
), {", ".join(steps)}
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed, NOT base_failed AND {post} >= 0.5 AS kept, round({post}, 6) AS posterior
FROM v, e{ROUNDS}
"""
