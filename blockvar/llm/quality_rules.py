"""Quality rules with host-level verdicts, in DataFrame functions only.

Each document is measured inside its own row: no exploded windows, so nothing but a few counts per document is
shuffled. Rule failures are summed by host, each host's failure rate is shrunk towards the corpus by a beta prior
fitted to all hosts, and the verdict of the host is joined back to its documents.

Defined cases: a null text has no words and fails ``few_words``; a document with a null host has no host verdict;
ties and repeated rows each count; an empty table gives an empty table; columns beside the three that are named are
ignored, whatever their names.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from blockvar.llm.common import SPACES, materialise, words_column

SYMBOLS = "#*$%&|<>"
WINDOW = 5
#: A host is rejected if more than this share of its documents, after shrinking, fails one rule.
HOST_LIMIT = 0.5
RULES = ("few_words", "repeated_words", "symbols", "repeated_lines")


def bound(value: Column, body: Callable[[Column], Column]) -> Column:
    """``body`` of a value that is evaluated once, however often the body names it."""
    return F.transform(F.array(value), body)[0]


def repeated_words(words: Column, width: int = WINDOW) -> Column:
    """Words that lie in a window of ``width`` words which the text holds twice or more.

    The hashes of all windows are sorted once with their positions; equal neighbours are repeats, and the words they
    cover follow from the gaps of the sorted positions, so the work is n log n for any text.
    """
    n = F.size(words)
    windows = F.when(n > width, F.transform(F.sequence(F.lit(0), n - width), lambda i: F.xxhash64(*[F.get(words, i + k) for k in range(width)])))

    def marked(ordered: Column) -> Column:
        same = lambda x, i: F.coalesce(F.get(ordered, i)["h"] == x["h"], F.lit(False))
        return F.filter(F.transform(ordered, lambda x, j: F.when(same(x, j - 1) | same(x, j + 1), x["i"])), lambda i: i.isNotNull())

    def gaps(hits: Column) -> Column:
        return F.aggregate(F.transform(hits, lambda p, j: F.least(F.lit(width), F.coalesce(F.get(hits, j + 1) - p, F.lit(width)))), F.lit(0).cast("long"), lambda total, gap: total + gap)

    def covered(hashes: Column) -> Column:
        pairs = F.array_sort(F.transform(hashes, lambda h, i: F.struct(h.alias("h"), i.alias("i"))))
        return bound(pairs, lambda ordered: bound(F.array_sort(marked(ordered)), gaps))

    distinct = lambda hashes: F.size(F.array_distinct(hashes)) == F.size(hashes)
    return bound(F.coalesce(windows, F.array().cast("array<bigint>")), lambda hashes: F.when(distinct(hashes), F.lit(0).cast("long")).otherwise(covered(hashes)))


def document_features(docs: DataFrame, text: str = "text", doc_id: str = "doc_id", host: str = "source") -> DataFrame:
    """Counts of every document: doc_id, host, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words."""
    body = F.coalesce(F.col(text), F.lit(""))
    rows = docs.select(F.col(doc_id).alias("doc_id"), F.col(host).alias("host"), body.alias("body"), words_column(F.col(text)).alias("words"))
    with_word = F.filter(F.split("body", "\n", -1), lambda line: F.translate(line, SPACES, "") != "")
    return rows.select(
        "doc_id",
        "host",
        F.size("words").cast("long").alias("n_words"),
        F.length(F.translate("body", SPACES, "")).cast("long").alias("word_chars"),
        (F.length("body") - F.length(F.translate("body", SYMBOLS, ""))).cast("long").alias("n_symbols"),
        bound(with_word, lambda x: F.size(x) - F.size(F.array_distinct(x))).cast("long").alias("n_dup_lines"),
        repeated_words(F.col("words")).alias("n_repeat_words"),
    )


def rule_failures(features: DataFrame) -> DataFrame:
    """Add one boolean per rule and ``base_failed``."""
    words = F.col("n_words")
    return features.withColumns(
        {
            "few_words": words < 10,
            "repeated_words": 100 * F.col("n_repeat_words") > 20 * words,
            "symbols": 10 * F.col("n_symbols") > words,
            "repeated_lines": 20 * F.col("n_dup_lines") > words,
        }
    ).withColumn("base_failed", F.col("few_words") | F.col("repeated_words"))


def host_verdicts(failures: DataFrame, limit: float = HOST_LIMIT) -> DataFrame:
    """One row per host: documents, and for each rule its failures, its shrunk rate; ``host_failed`` if one passes ``limit``.

    The beta prior of a rule has the mean and the variance of the hosts' raw rates (method of moments, weighing every
    host alike); where the hosts do not differ, or only one exists, the prior holds one document at the mean rate.
    """
    hosts = failures.where(F.col("host").isNotNull()).groupBy("host").agg(F.count("*").alias("docs"), *[F.sum(F.col(r).cast("long")).alias(f"{r}_fails") for r in RULES])
    rates = hosts.agg(*[f(F.col(f"{r}_fails") / F.col("docs")).alias(f"{r}_{n}") for r in RULES for n, f in (("mean", F.avg), ("var", F.var_pop))]).first()  # two numbers a rule
    for r in RULES:
        mean, var = rates[f"{r}_mean"] or 0.0, rates[f"{r}_var"] or 0.0
        weight = mean * (1 - mean) / var - 1 if var > 0 and mean * (1 - mean) > var else 1.0
        hosts = hosts.withColumn(f"{r}_rate", (F.col(f"{r}_fails") + mean * weight) / (F.col("docs") + weight))
    failed = F.greatest(*[F.col(f"{r}_rate") for r in RULES]) > limit
    return hosts.select("host", "docs", *[f"{r}_fails" for r in RULES], *[f"{r}_rate" for r in RULES], failed.alias("host_failed"))


def quality_rules(docs: DataFrame, text: str = "text", doc_id: str = "doc_id", host: str = "source", limit: float = HOST_LIMIT) -> DataFrame:
    """Counts, ``base_failed``, ``host_failed`` and ``kept`` of every document.

    The counts are written once (a few bytes per document), so that texts are read once for both the hosts' sums and
    the join back. The join is left to the planner: small host tables are broadcast by their measured size, larger
    ones are merged with skewed hosts split.
    """
    failures = rule_failures(materialise(document_features(docs, text, doc_id, host), "quality-features"))
    verdicts = host_verdicts(failures, limit).select("host", "host_failed")
    bad = F.coalesce(F.col("host_failed"), F.lit(False))
    return failures.join(verdicts, "host", "left").select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", bad.alias("host_failed"), (~F.col("base_failed") & ~bad).alias("kept"))


ORACLE_SQL = r"""
WITH d AS (SELECT doc_id, source AS host, coalesce(text, '') AS body FROM documents),
w AS (SELECT doc_id, host, body, list_filter(string_split_regex(body, '[\x20\x09-\x0D]+'), lambda x: x <> '') AS words,
      list_filter(string_split(body, chr(10)), lambda x: translate(x, ' ' || chr(9) || chr(10) || chr(11) || chr(12) || chr(13), '') <> '') AS lines FROM d),
g AS (SELECT doc_id, unnest(range(1, len(words) - 3)) AS i, words FROM w WHERE len(words) >= 5),
h AS (SELECT doc_id, i, array_to_string(words[i:i+4], ' ') AS gram FROM g),
rep AS (SELECT doc_id, i FROM (SELECT doc_id, i, count(*) OVER (PARTITION BY doc_id, gram) AS c FROM h) WHERE c > 1),
cov AS (SELECT doc_id, sum(least(5, coalesce(nxt - i, 5))) AS n FROM (SELECT doc_id, i, lead(i) OVER (PARTITION BY doc_id ORDER BY i) AS nxt FROM rep) GROUP BY doc_id),
f AS (SELECT w.doc_id, host, CAST(len(words) AS BIGINT) AS n_words,
      CAST(length(translate(body, ' ' || chr(9) || chr(10) || chr(11) || chr(12) || chr(13), '')) AS BIGINT) AS word_chars,
      CAST(length(body) - length(translate(body, '#*$%&|<>', '')) AS BIGINT) AS n_symbols,
      CAST(len(lines) - len(list_distinct(lines)) AS BIGINT) AS n_dup_lines,
      CAST(coalesce(n, 0) AS BIGINT) AS n_repeat_words FROM w LEFT JOIN cov ON cov.doc_id = w.doc_id),
r AS (SELECT *, n_words < 10 AS few, 100 * n_repeat_words > 20 * n_words AS rpt, 10 * n_symbols > n_words AS sym, 20 * n_dup_lines > n_words AS dup FROM f),
hosts AS (SELECT host, count(*) AS docs, sum(CAST(few AS INT)) AS a, sum(CAST(rpt AS INT)) AS b, sum(CAST(sym AS INT)) AS c, sum(CAST(dup AS INT)) AS e FROM r WHERE host IS NOT NULL GROUP BY host),
per_rule AS (UNPIVOT hosts ON a, b, c, e INTO NAME rule VALUE fails),
prior AS (SELECT rule, avg(fails / docs) AS m, var_pop(fails / docs) AS v FROM per_rule GROUP BY rule),
wt AS (SELECT rule, m, CASE WHEN v > 0 AND m * (1 - m) > v THEN m * (1 - m) / v - 1 ELSE 1.0 END AS k FROM prior),
verdict AS (SELECT host, max((fails + m * k) / (docs + k)) > 0.5 AS bad FROM per_rule JOIN wt USING (rule) GROUP BY host)
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, (few OR rpt) AS base_failed,
       coalesce(bad, FALSE) AS host_failed, NOT (few OR rpt) AND NOT coalesce(bad, FALSE) AS kept
FROM r LEFT JOIN verdict ON verdict.host = r.host
"""
