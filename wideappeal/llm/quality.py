"""Quality rules of documents, and a verdict on the hosts (sources) they come from.

Rule failures are aggregated by source, shrunk with an empirical beta prior, and a source that is credibly worse than
the corpus (its lower posterior bound exceeds `worse` times the rate of all) is rejected with all its documents.
"""

from __future__ import annotations

from collections import Counter
from itertools import chain

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from wideappeal.llm.common import SPACES, small, stash, word_count
from wideappeal.llm.shrink import bound, strength, strength_sql, too_bad, too_bad_sql
from wideappeal.session import ship

LEAST_WORDS, MOST_REPEAT = 50, 50
MOST_SOURCES = 200_000


def repeat_words(text: str | None) -> int:
    """Words that lie in a 3-word window found twice or more in the text, the first occurrence included."""
    words = text.encode("utf-8", "surrogatepass").split() if text else []
    if len(words) < 4:
        return 0
    windows = list(zip(words, words[1:], words[2:]))
    if len(set(windows)) == len(windows):
        return 0
    often = {k for k, c in Counter(windows).items() if c > 1}
    return len(set(chain.from_iterable((i, i + 1, i + 2) for i, k in enumerate(windows) if k in often)))


@F.pandas_udf(T.LongType())
def _repeat_words(text: pd.Series) -> pd.Series:
    return pd.Series([repeat_words(t) for t in text], dtype="int64")


MEASURES = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed")


def measure(docs: DataFrame) -> DataFrame:
    """docs with n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed; columns of these names are replaced."""
    keep = [c for c in docs.columns if c.lower() not in MEASURES]
    return _measured(docs, keep).select(*[F.col(f"row.`{c}`").alias(c) for c in keep], *MEASURES)


def _measured(docs: DataFrame, keep: list[str]) -> DataFrame:
    """row (the columns of docs to keep, untouched), source, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed.

    Null and empty texts have no words and fail.
    """
    text = F.coalesce(F.col("text").cast("string"), F.lit(""))
    symbols = "#*$%&|<>"
    has_word = lambda x: F.length(F.translate(x, SPACES, "")) > 0
    lines = F.filter(F.split(text, "\n", -1), has_word)
    own = {
        "n_words": word_count(F.col("text").cast("string")),
        "word_chars": F.length(F.translate(text, SPACES, "")).cast("long"),
        "n_symbols": (F.length(text) - F.length(F.translate(text, symbols, ""))).cast("long"),
        "n_dup_lines": (F.size(lines) - F.size(F.array_distinct(lines))).cast("long"),
        "n_repeat_words": _repeat_words(F.col("text").cast("string")),
    }
    out = docs.select(F.struct(*[F.col(f"`{c}`") for c in keep]).alias("row"), F.col("source").alias("source"), *[c.alias(k) for k, c in own.items()])
    return out.withColumn("base_failed", (F.col("n_words") < LEAST_WORDS) | (100 * F.col("n_repeat_words") > MOST_REPEAT * F.col("n_words")))


def bad_sources(measured: DataFrame, worse: float = 2.0, z: float = 1.645) -> DataFrame:
    """(bad_source, source_bad) of rejected sources from rows (source, base_failed): those whose lower posterior bound
    exceeds `worse` times the failure rate of all documents, or half way from that rate to 1 where that is less."""
    by = measured.groupBy("source").agg(F.count(F.lit(1)).alias("n"), F.sum(F.col("base_failed").cast("long")).alias("x"))
    k = F.broadcast(strength(by))  # one row
    low = bound(F.col("n").cast("double"), F.col("x").cast("double"), F.col("p"), F.col("kappa"), z)
    return by.join(k).filter(low > too_bad(F.col("p"), worse)).select(F.col("source").alias("bad_source"), F.lit(True).alias("source_bad"))


def _judged(docs: DataFrame, keep: list[str], worse: float, z: float) -> DataFrame:
    """What `_measured` gives, and kept. Texts are read once: what is judged is written to the shared folder, then joined
    to the verdicts on sources."""
    judged = stash(_measured(docs, keep), "quality")
    bad = small(bad_sources(judged, worse, z), MOST_SOURCES)
    out = judged.join(bad, judged["source"].eqNullSafe(bad["bad_source"]), "left")
    return out.withColumn("kept", ~F.col("base_failed") & F.col("source_bad").isNull())


def judge(docs: DataFrame, columns: list[str], worse: float = 2.0, z: float = 1.645) -> DataFrame:
    """The named columns of docs (text, source, ...) with the measures of `measure` and kept.

    Null sources are one source; repeated rows count as often as they occur; null and empty texts fail; an empty table
    gives no rows. Named columns that are called like a measure, or kept, are replaced by it; others stay as they are.
    """
    ship(docs.sparkSession)
    own = {*MEASURES, "kept"}
    keep = [c for c in columns if c.lower() not in own]
    out = _judged(docs, keep, worse, z)
    return out.select(*[F.col(f"row.`{c}`").alias(c) for c in keep], *MEASURES, "kept")


def drop_rejected(docs: DataFrame, worse: float = 2.0, z: float = 1.645) -> DataFrame:
    """The rows of docs that `judge` keeps, with all their columns whatever these are called."""
    ship(docs.sparkSession)
    return _judged(docs, docs.columns, worse, z).filter("kept").select("row.*")


def judge_sql(worse: float = 2.0, z: float = 1.645) -> str:
    return f"""
WITH d AS (SELECT doc_id, source, coalesce(text, '') AS t, regexp_extract_all(coalesce(text, ''), '[^\\x20\\x09-\\x0D]+') AS w FROM documents),
g AS (SELECT doc_id, i, w[i] || ' ' || w[i+1] || ' ' || w[i+2] AS k FROM (SELECT doc_id, w, unnest(range(1, len(w) - 1)) AS i FROM d)),
r AS (SELECT doc_id, i, count(*) OVER (PARTITION BY doc_id, k) AS c FROM g),
rep AS (SELECT doc_id, count(DISTINCT i + o) AS n FROM (SELECT doc_id, i, unnest([0, 1, 2]) AS o FROM r WHERE c > 1) GROUP BY doc_id),
b AS (SELECT d.doc_id, d.source, len(w)::BIGINT AS n_words, coalesce(list_sum(list_transform(w, lambda x: length(x))), 0)::BIGINT AS word_chars,
        length(regexp_replace(t, '[^#*$%&|<>]', '', 'g'))::BIGINT AS n_symbols,
        (len(list_filter(string_split(t, chr(10)), lambda x: regexp_matches(x, '[^\\x20\\x09-\\x0D]'))) - len(list_distinct(list_filter(string_split(t, chr(10)), lambda x: regexp_matches(x, '[^\\x20\\x09-\\x0D]')))))::BIGINT AS n_dup_lines,
        coalesce(rep.n, 0)::BIGINT AS n_repeat_words FROM d LEFT JOIN rep USING (doc_id)),
f AS (SELECT *, n_words < {LEAST_WORDS} OR 100*n_repeat_words > {MOST_REPEAT}*n_words AS base_failed FROM b),
s AS (SELECT source, count(*) AS n, sum(base_failed::INT) AS x FROM f GROUP BY source),
k AS ({strength_sql('s')}),
bad AS (SELECT source FROM (SELECT source, n, p, kappa, (x + kappa*p)/(n + kappa) AS m FROM s, k) WHERE m - {z}*sqrt(m*(1-m)/(n+kappa+1)) > {too_bad_sql('p', worse)})
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed,
  NOT base_failed AND NOT EXISTS (SELECT 1 FROM bad WHERE bad.source IS NOT DISTINCT FROM f.source) AS kept FROM f"""
