"""Operator 5: line-first quality rules, in built-in functions only.

Each line is judged by itself (symbols, navigation, boilerplate, shouting, lines without any
sentence, repeats of an earlier line); failing lines go, and a document that loses too much of
its text is rejected.  Words in repeated three-word windows are found inside the row, by
sorting hashed windows, so nothing is shuffled.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

BLANKS = " \t\n\x0b\x0c\r"
SYMBOLS = "#*$%&|<>"
BOILERPLATE = r"(?i)\b(cookies?|javascript|privacy policy|terms of (use|service)|all rights reserved|click here|sign up|log ?in|subscribe|read more|share this|lorem ipsum)\b"
NAVIGATION = r"(?i)(^\s*(home|menu|search|contact|about( us)?|next|previous|skip to content)\s*$)|(\|[^|]*\|[^|]*\|)|(»|›|>>)"
SENTENCE_END = r"[.!?…:;。！？][\"'”’)\]*]*\s*$"
#: Share of a text's word characters that line rules may remove.
MOST_LOST = 0.5
FEW_REPEATS = 48


def _blank_free(text: Column) -> Column:
    return F.translate(text, BLANKS, "")


def words_of(text: Column) -> Column:
    return F.filter(F.split(text, "[ \\t-\\r]+"), lambda w: w != "")


def _covered(positions: Column) -> Column:
    """Words that windows of three at sorted ``positions`` cover."""
    start = F.struct(F.lit(0).cast("long").alias("n"), F.lit(-3).alias("last"))
    step = lambda a, p: F.struct((a["n"] + F.least(F.lit(3), p - a["last"])).alias("n"), p.alias("last"))
    return F.aggregate(positions, start, step, lambda a: a["n"])


def with_repeats(frame: DataFrame, words: str) -> DataFrame:
    """Adds ``n_repeat_words``: words in three-word windows found twice or more in the row."""
    w = F.col(words)
    windows = F.transform(F.sequence(F.lit(0), F.size(w) - 3), lambda i: F.xxhash64(F.get(w, i), F.get(w, i + 1), F.get(w, i + 2)))
    frame = frame.withColumn("_win", F.when(F.size(w) >= 3, windows).otherwise(F.array().cast("array<bigint>")))
    frame = frame.withColumn("_sorted", F.when(F.size(F.array_distinct("_win")) < F.size("_win"), F.sort_array("_win")))
    s = F.col("_sorted")
    frame = frame.withColumn("_twice", F.array_distinct(F.filter(s, lambda x, i: x == F.get(s, i - 1))))
    t, win = F.col("_twice"), F.col("_win")
    # few repeated windows: look each window up among them; many: sort (window, position)
    few = F.filter(F.sequence(F.lit(0), F.size(win) - 1), lambda i: F.array_contains(t, F.get(win, i)))
    frame = frame.withColumn("_pairs", F.when(F.size(t) > FEW_REPEATS, F.sort_array(F.transform(win, lambda h, i: F.struct(h.alias("h"), i.alias("i"))))))
    p = F.col("_pairs")
    same = lambda x, other: F.coalesce(F.get(p, other)["h"] == x["h"], F.lit(False))
    many = F.sort_array(F.transform(F.filter(p, lambda x, i: same(x, i - 1) | same(x, i + 1)), lambda x: x["i"]))
    frame = frame.withColumn("_at", F.when(F.size(t) > FEW_REPEATS, many).when(F.size(t) > 0, few))
    n = F.coalesce(_covered(F.col("_at")), F.lit(0).cast("long"))
    return frame.withColumn("n_repeat_words", n).drop("_win", "_sorted", "_twice", "_pairs", "_at")


def good_line(line: Column) -> Column:
    """Whether a line with words passes the rules that need no other line."""
    size = F.greatest(F.length(_blank_free(line)), F.lit(1))
    symbols = F.length(line) - F.length(F.translate(line, SYMBOLS, ""))
    shouts = F.length(line) - F.length(F.translate(line, "!", ""))
    ends = line.rlike(SENTENCE_END)
    long_enough = F.size(F.split(F.trim(line), " +")) >= 4
    return (symbols * 10 <= size) & (shouts * 12 <= size) & (ends | long_enough) & ~line.rlike(NAVIGATION) & ~line.rlike(BOILERPLATE)


def judge(docs: DataFrame, id_col="doc_id", text_col="text", most_lost=MOST_LOST, keep_text=False) -> DataFrame:
    """One row per row: (id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed, kept[, text]).

    Null and empty texts have no words and fail.  With ``keep_text`` the surviving lines are
    returned too.  Extra columns are ignored.
    """
    lines = F.filter(F.split(F.col("_t"), "\n"), lambda x: F.length(_blank_free(x)) > 0)
    x = docs.select(F.col(id_col).alias("id"), F.coalesce(F.col(text_col), F.lit("")).alias("_t"))
    x = x.withColumn("_w", words_of(F.col("_t"))).withColumn("_l", lines)
    x = x.withColumn("_u", F.array_distinct("_l"))
    x = with_repeats(x, "_w")
    x = x.withColumn("_g", F.filter("_u", good_line))
    n = F.size("_w").cast("long")
    kept_chars = F.aggregate("_g", F.lit(0).cast("long"), lambda a, line: a + F.length(_blank_free(line)))
    x = x.select(
        "id",
        n.alias("n_words"),
        F.length(_blank_free(F.col("_t"))).cast("long").alias("word_chars"),
        (F.length("_t") - F.length(F.translate("_t", SYMBOLS, ""))).cast("long").alias("n_symbols"),
        (F.size("_l") - F.size("_u")).cast("long").alias("n_dup_lines"),
        "n_repeat_words",
        ((n < 50) | (100 * F.col("n_repeat_words") > 50 * n)).alias("base_failed"),
        kept_chars.alias("_kept"),
        F.array_join("_g", "\n").alias("text"),
    )
    enough = F.col("_kept") >= (1 - most_lost) * F.col("word_chars")
    out = x.withColumn("kept", ~F.col("base_failed") & enough)
    names = ["id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept"]
    return out.select(*names, *(["text"] if keep_text else []))
