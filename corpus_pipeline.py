"""A corpus pipeline over ``documents``: each stage works on all that its predecessor kept.

Toxic documents go; lines that earlier documents hold already go from later ones; of each group of near duplicates one
document stays; sources are mixed to their target weights; what is left is packed into sequences.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tributary.llm import lines, minhash, mixing, packing, toxicity
from tributary.llm.common import row_key
from tributary.plans.snapshot import Workspace, scratch
from tributary.session import table

COLUMNS = ("doc_id", "text", "lang", "source", "n_chars")


def drop_toxic(spark, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the chain does not call toxic, unchanged."""
    docs = docs.select(*COLUMNS)
    chain = toxicity.train(docs, table(spark, sf_dir, "labels"))
    return toxicity.score_rows(docs, chain).where(~F.col("toxic")).select(*COLUMNS)


def dedup_lines(spark, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without the lines that earlier ones hold; those that keep nothing of what they had go."""
    kept = lines.dedup_rows(docs.select(*COLUMNS))
    gone = (F.size("removed") > 0) & (F.trim("kept_text") == "")
    text = F.when(F.size("removed") > 0, F.col("kept_text")).otherwise(F.col("text"))
    chars = F.when(F.size("removed") > 0, F.length("kept_text").cast("bigint")).otherwise(F.col("n_chars"))
    return kept.where(~F.coalesce(gone, F.lit(False))).select("doc_id", text.alias("text"), "lang", "source", chars.alias("n_chars"))


def drop_near_duplicates(spark, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The first document of each group of five-word shingle sets that are 0.8 alike or more, as one row.

    First is the smallest id; of rows that repeat it one stays. Rows with a null id or a text without words are in no group and stay.
    """
    ws, docs = Workspace(spark, "near-rows"), docs.select(*COLUMNS)
    # rows are told apart by all their columns, so that an id that repeats names no other row
    keyed = docs.where("doc_id is not null").withColumn("_row", row_key(docs))
    found = minhash.near_duplicates(keyed, width=5, least=80, id_col="_row").withColumnRenamed("doc_id", "_row")
    found = found.groupBy("_row", "n_shingles", "component_id").agg(F.count(F.lit(1)).alias("same"))
    found = ws.put(found.join(keyed.select("_row", "doc_id").distinct(), "_row"), "found")
    worded = found.where("n_shingles > 0").groupBy("component_id").agg(F.min(F.struct("doc_id", "_row", "same")).alias("first")).select("first._row", "first.same")
    worded = ws.put(worded, "first")
    single = worded.where("same = 1").select("_row").unionByName(found.where("n_shingles = 0").select("_row"))
    out = keyed.join(single, "_row", "left_semi")
    again = worded.where("same > 1")
    if not again.isEmpty():
        out = out.unionByName(keyed.join(again, "_row", "left_semi").dropDuplicates(["_row"]))
    return out.select(*COLUMNS).unionByName(docs.where("doc_id is null").select(*COLUMNS))


def mix_sources(spark, docs: DataFrame, sf_dir: str) -> DataFrame:
    """As many copies of each row as the mix takes, whatever its id; copies are rows."""
    return mixing.mix_rows(docs.select(*COLUMNS))


def pack_sequences(spark, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces with their places in sequences of at most 4096 tokens."""
    return packing.pack(docs)


STAGES = [
    ("toxicity", drop_toxic),
    ("line dedup", dedup_lines),
    ("MinHash near-dedup", drop_near_duplicates),
    ("source mixing", mix_sources),
    ("best-fit packing", pack_sequences),
]

#: SQL cannot express the stages; tests/llm/test_pipeline.py holds what they keep against brute-force versions.
ORACLE_SQL = None


def run(spark, sf_dir: str) -> DataFrame:
    """All stages over ``documents``; each is written and read again, and what it needed on the way is deleted."""
    ws = Workspace(spark, "pipeline")
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        with scratch():
            docs = ws.put(stage(spark, docs, sf_dir), name.replace(" ", "-"))
        ws.trim(1)
    return STAGES[-1][1](spark, docs, sf_dir)
