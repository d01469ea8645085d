"""Operator 7: quality by an interpolated modified Kneser-Ney model of the trusted texts.

``symbols`` (the default) counts code points of an unbounded alphabet, ``ngrams`` whole words; both
keep counts, probabilities and scores in sharded tables.  Each text's perplexity is compared with a
quantile of the trusted texts of its language.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from dyadfactor.llm import ngrams, symbols
from dyadfactor.llm.common import stored

#: Trusted ids up to which they go to every task (a long each).
COPIED_IDS = 4 << 20
#: Quantile of the trusted texts' perplexities in a language, slack on it, and units of evidence added at the model's mean.
QUANTILE, SLACK, PRIOR = 0.995, 1.10, {"symbol": 48, "word": 8}


def _scores(x: DataFrame, good: DataFrame, some: bool, unit: str) -> DataFrame:
    """(id, lang, fold, n_symbols, b0, b1) of every row."""
    if some:  # texts move only where the trusted ids are too many to copy
        small = good.count() <= COPIED_IDS
        trusted = x.join(F.broadcast(good) if small else good.hint("shuffle_hash"), x["id"] == good["_g"], "left_semi")
    else:
        trusted = x
    if unit == "symbol":
        return symbols.scored(x.select("id", "lang", "fold", "text"), trusted.select("fold", "text"))
    rows = stored(x.withColumn("rid", F.monotonically_increasing_id()))  # the row number names a row in both readings
    bits = ngrams.bits(rows.select("rid", "text"), stored(trusted.select(F.col("fold").cast("long").alias("rid"), "text")))
    return rows.join(bits, "rid", "left").select("id", "lang", "fold", F.coalesce("n_words", F.lit(0)).alias("n_symbols"), "b0", "b1")


def classify(docs: DataFrame, labels: DataFrame, id_col="doc_id", text_col="text", lang_col="lang", quantile=QUANTILE, slack=SLACK, unit="symbol") -> DataFrame:
    """One row per row: (id, lang, n_symbols, perplexity, threshold, kept).

    ``labels`` (id, quality): texts with quality 1 are trusted; without any, all texts are.  A
    trusted text is scored by the fold that it is not counted in, other texts by the mean of both.
    Null, empty and blank texts have no perplexity and are not kept; a language without trusted
    texts (null too) has the threshold of all.  Repeated rows and texts of any length are scored
    row by row; equal texts fall in one fold.  Extra columns are ignored.  Empty input: no rows.
    """
    if unit not in PRIOR:
        raise ValueError("unit is 'symbol' or 'word'")
    good = labels.where("quality = 1").select(F.col(id_col).alias("_g")).distinct()
    some = not good.isEmpty()
    fold = F.pmod(F.xxhash64(F.col(text_col)), F.lit(symbols.FOLDS)).cast("int")
    x = docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text"), F.col(lang_col).cast("string").alias("lang"), fold.alias("fold"))
    head = stored(_scores(x, good, some, unit))
    head = head.join(good, head["id"] == good["_g"], "left").withColumn("trusted", F.col("_g").isNotNull() | F.lit(not some))
    other = F.when(F.col("fold") == 0, F.col("b1")).otherwise(F.col("b0"))
    bits = F.when(F.col("trusted"), other).otherwise((F.col("b0") + F.col("b1")) / 2)
    scored = head.select("id", "lang", "trusted", "n_symbols", F.when(F.col("n_symbols") > 0, bits).alias("bits"))
    mean = scored.agg(F.sum("bits") / F.greatest(F.sum("n_symbols"), F.lit(1))).first()[0] or 0.0
    more = PRIOR[unit]
    ppl = F.when(F.col("n_symbols") > 0, F.pow(F.lit(2.0), (F.col("bits") + more * mean) / (F.col("n_symbols") + 1 + more)))
    scored = stored(scored.withColumn("perplexity", ppl))
    base = scored.where("trusted and perplexity is not null")
    bounds = stored(base.groupBy("lang").agg(F.percentile_approx("perplexity", quantile, 10_000).alias("_t")).select(F.col("lang").alias("_lang"), "_t"))
    every = base.agg(F.percentile_approx("perplexity", quantile, 10_000)).first()[0]
    out = scored.join(bounds, scored["lang"] == bounds["_lang"], "left")  # a row per language, written, so the engine knows its size
    limit = F.coalesce("_t", F.lit(every).cast("double")) * slack
    return out.select("id", "lang", "n_symbols", "perplexity", limit.alias("threshold"), F.coalesce(F.col("perplexity") <= limit, F.lit(False)).alias("kept"))
