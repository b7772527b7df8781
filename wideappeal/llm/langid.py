"""Language identification with word-first backoff.

Known words score by their log frequency in each language. An unseen word falls back to its longest character
n-grams that are known (5 down to 1 characters, word ends marked): the mean of their log frequencies. The model is
fitted on a bounded sample of labelled rows and is bounded itself, so it is broadcast.
"""

from __future__ import annotations

import re
import uuid

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from wideappeal.session import ship

#: Bounds of the model: labelled rows used, words and n-grams kept (the most frequent, ties by code point).
SAMPLE_ROWS, MOST_WORDS, MOST_GRAMS, LONGEST = 6_000, 150_000, 150_000, 5
LETTER = re.compile(r"[^\W\d_]")
EDGE = "\"'.,;:!?()[]{}<>|*#$%&-_/\\0123456789"
_models: dict = {}


def held_out(doc_id: Column, k: int = 3, r: int = 1) -> Column:
    """crc32 of the id as text, modulo k, equals r."""
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % k == r, F.lit(False))


def fit(docs: DataFrame, train: Column, sample_rows: int = SAMPLE_ROWS) -> dict:
    """Word and n-gram log frequencies by language from about sample_rows labelled rows, drawn by a hash of id, text and lang.

    Repeated rows are drawn alike; null texts and languages teach nothing; an empty table gives a model without
    languages, which predicts 'und'. Words are what ASCII white space separates, lower-cased, here and in predictions.
    """
    from wideappeal.llm.common import cut

    labelled = docs.filter(train & F.col("lang").isNotNull() & F.col("text").isNotNull())
    n = labelled.count()
    if n > sample_rows:
        labelled = labelled.filter(F.pmod(F.xxhash64("doc_id", "text", "lang"), F.lit(1 << 30)) < int((1 << 30) * sample_rows / n))
    word = F.explode(F.split(F.lower(F.col("text")), r"\s+"))
    words = labelled.select("lang", word.alias("w")).select("lang", F.btrim("w", F.lit(EDGE)).alias("w")).filter("w <> ''")
    counts = cut(words.groupBy("lang", "w").agg(F.count(F.lit(1)).alias("c")))
    langs = [r["lang"] for r in counts.select("lang").distinct().orderBy("lang").collect()]
    known = counts.groupBy("w").agg(F.map_from_entries(F.collect_list(F.struct("lang", "c"))).alias("by"), F.sum("c").alias("n"))
    known = known.filter("n > 1").orderBy(F.desc("n"), "w").limit(MOST_WORDS).collect()
    marked = F.concat(F.lit("^"), F.col("w"), F.lit("$"))
    sizes = F.sequence(F.lit(1), F.lit(LONGEST))
    grams = F.flatten(F.transform(sizes, lambda k: F.when(F.length(marked) >= k, F.transform(F.sequence(F.lit(1), F.length(marked) - k + 1), lambda i: F.substring(marked, i, k))).otherwise(F.array().cast("array<string>"))))
    g = counts.filter(F.length("w") < 60).select("lang", F.explode(grams).alias("g")).groupBy("lang", "g").agg(F.count(F.lit(1)).alias("c"))
    g = g.groupBy("g").agg(F.map_from_entries(F.collect_list(F.struct("lang", "c"))).alias("by"), F.sum("c").alias("n"))
    g = g.orderBy(F.desc("n"), "g").limit(MOST_GRAMS).collect()

    def table(rows, key):
        names = [r[key] for r in rows]
        m = np.array([[r["by"].get(x, 0) for x in langs] for r in rows], np.float64).reshape(len(rows), len(langs))
        return names, m

    def log_frequency(m):
        """Frequencies smoothed towards those of all languages, so a language with few rows gains nothing by it."""
        if not m.size:
            return m
        overall = (m.sum(1, keepdims=True) + 0.1) / (m.sum() + 0.1 * len(m))
        return np.log((m + 3.0 * overall) / (m.sum(0) + 3.0))

    names, m = table(known, "w")
    word_lp = log_frequency(m)
    gnames, gm = table(g, "g")
    size = np.array([len(x) for x in gnames], np.int64)
    gram_lp = np.zeros_like(gm)
    for k in range(1, LONGEST + 1):
        at = size == k
        if at.any():
            gram_lp[at] = log_frequency(gm[at])
    return {"langs": langs, "words": names, "word_lp": word_lp.astype(np.float32), "grams": gnames, "gram_lp": gram_lp.astype(np.float32)}


class Scorer(dict):
    """Raw token -> row of the score matrix; unseen tokens are scored once and remembered (bounded)."""

    most = 100_000

    def __init__(self, model: dict):
        super().__init__()
        self.langs, self.known = model["langs"], {w: i for i, w in enumerate(model["words"])}
        self.grams, self.gram_lp, self.word_lp = {g: i for i, g in enumerate(model["grams"])}, model["gram_lp"], model["word_lp"]
        self.rows = np.zeros((1024, len(self.langs)), np.float32)

    def score(self, token: str) -> np.ndarray:
        w = token.strip(EDGE)
        if not w:
            return np.zeros(len(self.langs), np.float32)
        i = self.known.get(w)
        if i is not None:
            return self.word_lp[i]
        marked = f"^{w}$"
        for k in range(min(LONGEST, len(marked)), 0, -1):
            got = [j for p in range(len(marked) - k + 1) if (j := self.grams.get(marked[p : p + k])) is not None]
            if got:
                return self.gram_lp[got].mean(0)
        return np.zeros(len(self.langs), np.float32)

    def __missing__(self, token: bytes) -> int:
        n = len(self)
        if n >= len(self.rows):
            self.rows = np.concatenate([self.rows, np.zeros_like(self.rows)])
        self.rows[n] = self.score(token.decode("utf-8", "surrogatepass"))
        self[token] = n
        return n

    def predict(self, text: str | None) -> tuple[str, float]:
        """Best language and its share of the posterior; 'und' and 0 without letters or without a model."""
        if not text or not self.langs or not LETTER.search(text):
            return "und", 0.0
        if len(self) > self.most:
            self.clear()
        tokens = text.lower().encode("utf-8", "surrogatepass").split()
        at = np.fromiter(map(self.__getitem__, tokens), np.int64, len(tokens))
        s = self.rows[at].sum(0, dtype=np.float64)
        p = np.exp(s - s.max())
        best = int(p.argmax())
        return self.langs[best], float(p[best] / p.sum())


def predict(docs: DataFrame, model: dict) -> DataFrame:
    """docs with lang_pred and score, which replace columns of these names; all others stay whatever they are called.
    Only the text is an input of a prediction; null text is 'und'; repeated rows return alike; an empty table gives no rows."""
    ship(docs.sparkSession)
    shared = docs.sparkSession.sparkContext.broadcast(model)
    key = uuid.uuid4().hex  # names the model in workers that serve several queries

    @F.pandas_udf("lang_pred string, score double")
    def guess(text: pd.Series) -> pd.DataFrame:
        if key not in _models:
            _models.clear()
            _models[key] = Scorer(shared.value)
        scorer = _models[key]
        return pd.DataFrame([scorer.predict(t) for t in text], columns=["lang_pred", "score"])

    keep = [c for c in docs.columns if c.lower() not in ("lang_pred", "score")]
    row = F.struct(*[F.col(f"`{c}`") for c in keep])
    out = docs.select(row.alias("row"), guess(F.col("text").cast("string")).alias("guess"))
    return out.select("row.*", "guess.lang_pred", "guess.score")
