"""Corpus cleaning in five stages over ``documents``; each takes (spark, docs, sf_dir) and returns a DataFrame.

Every stage is written as Parquet in the shared folder and read again before the next.
"""

from __future__ import annotations

from pyspark.sql import functions as F

from dyadfactor.llm import nearcopies, packing, pii, simhash, spans, toxicity
from dyadfactor.llm.common import components, stored, table
from dyadfactor.llm.queries import vocabulary_path

COLUMNS = ("doc_id", "text", "lang", "source", "n_chars")
TOXIC_SCORE = 0.3


def drop_toxic(spark, docs, sf_dir):
    """Rows whose toxicity score is below the threshold; the lexicon is learned from the labelled training rows.

    Null and empty texts score as no match and stay; repeated rows are judged alike; null ids stay
    or go by their text; other columns than those of documents are left out.
    """
    model = toxicity.fit(docs, table(spark, sf_dir, "labels").where(toxicity.in_training()))
    scored = docs.select(*COLUMNS).mapInArrow(_clean_rows(model), docs.select(*COLUMNS).schema)
    return scored


def _clean_rows(model):
    score = toxicity._score(model)

    def run(batches):
        import pyarrow.compute as pc

        for batch in batches:
            for out in score([batch]):
                yield batch.filter(pc.less(out.column(1), TOXIC_SCORE))

    return run


def drop_near_copies(spark, docs, sf_dir):
    """One row of each class stays, the one with the smallest id; rows without an id stay.

    Rows are in one class that links connect: SimHash fingerprints at most four bits apart, or
    five-word shingle sets with a similarity of 0.8 or more.  Of rows that repeat both id and text
    one stays.  Rows that share an id but not a text cannot be told apart by what links report, so
    all their different texts stay.
    """
    docs = docs.select(*COLUMNS)
    mark = F.xxhash64(F.coalesce("text", F.lit("")), F.col("text").isNull())
    many = docs.where("doc_id is not null").groupBy("doc_id").agg(F.count("*").alias("n"), F.min(mark).alias("a"), F.max(mark).alias("b")).where("n > 1")
    many = stored(many.select("doc_id", (F.col("a") < F.col("b")).alias("differ")))
    several = many.where("differ").select("doc_id")
    alone = docs.join(several, "doc_id", "left_anti")
    found = simhash.near_duplicates(alone).where("id <> component").select(F.col("id").alias("a"), F.col("component").alias("b"))
    found = stored(found)
    classes = components(found.unionByName(nearcopies.links(alone, known=found)))
    gone = classes.where("node <> component").select(F.col("node").alias("doc_id")).distinct()
    left = docs.join(stored(gone), "doc_id", "left_anti")
    # only rows of repeated ids are moved to be compared
    again = left.join(many.select("doc_id"), "doc_id", "left_semi").withColumn("_m", mark).dropDuplicates(["doc_id", "_m"]).drop("_m")
    return left.join(many.select("doc_id"), "doc_id", "left_anti").select(*COLUMNS).unionByName(again.select(*COLUMNS))


def drop_repeated_spans(spark, docs, sf_dir):
    """Words of long spans that stand in a smaller id are cut out; texts left without words go."""
    cut = spans.remove_repeated_spans(docs.select(*COLUMNS), carry=("lang", "source")).where("n_words > n_removed or n_removed = 0")
    text = F.col("kept").alias("text")
    return cut.select(F.col("id").alias("doc_id"), text, "lang", "source", F.length("kept").cast("long").alias("n_chars"))


def hide_personal_data(spark, docs, sf_dir):
    """Texts with every personal-data span replaced by its kind."""
    clean = pii.redact(docs.select(*COLUMNS))
    return clean.withColumn("n_chars", F.length("text").cast("long")).select(*COLUMNS)


def pack_sequences(spark, docs, sf_dir):
    """Pieces of all texts in bins of permitted lengths, in tokens of the tokenising operator's vocabulary.

    Null and empty texts get a row without a bin; repeated rows and null ids are packed like any other.
    """
    return packing.pack_documents(docs, vocabulary=vocabulary_path()).withColumnRenamed("id", "doc_id")


STAGES = [
    ("toxicity", drop_toxic),
    ("simhash_near_dedup", drop_near_copies),
    ("substring_dedup", drop_repeated_spans),
    ("pii", hide_personal_data),
    ("best_fit_packing", pack_sequences),
]
#: The stages learn, search and iterate; SQL cannot express them.  Tests compare with brute force.
ORACLE_SQL = None


def run(spark, sf_dir):
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES:
        out = stage(spark, docs, sf_dir)
        docs = out if name == STAGES[-1][0] else stored(out)
    return docs


def queries():
    return {"pipeline": run}


def oracle_sql():
    return {"pipeline": ORACLE_SQL} if ORACLE_SQL else {}
