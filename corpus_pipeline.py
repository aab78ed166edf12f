"""A corpus pipeline of five stages; each reads what the one before has kept.

Quality rules drop repetitive and tiny documents, the quality classifier drops what looks like documents marked bad,
line dedup removes lines that many documents share, near-duplicate groups keep one document, and packing lays the rest
out in training sequences. ``ORACLE_SQL`` is None: tokenisation, signatures and the discriminant are beyond SQL, and
the stages are tested against plain versions in tests/llm.
"""

from __future__ import annotations

import uuid

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from pointcount.llm import lines, neardup, packing, quality_model, rules
from pointcount.llm.common import among, documents, per_batch, saved, sent_ids, shared_dir

ORACLE_SQL = None


def quality_rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The rows that pass the repetition rules, with all their columns.

    Null and empty texts and texts of under ten words fail and go; a null id or a null in any other column does not
    matter; repeated rows are judged each; extra columns pass through, whatever their names; an empty table stays empty.
    """
    return rules.kept_documents(docs)


def quality_classifier(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Learns from labelled rows of the whole corpus, judges the rows of ``docs`` by the threshold of the operator's own
    verdict (``quality_model.GOOD``).

    Texts are not shuffled: the labelled ids go to every task while they fit ``IDS_BYTES``; beyond that the statistics
    of all documents are taken, and those few numbers are joined with the labels. Null and empty texts are scored as empty
    ones; rows without an id are judged and never learnt from; without labels of both classes every score is 0.5, which
    says nothing, so all rows stay.
    """
    labels = spark.read.parquet(f"{sf_dir}/labels.parquet")
    stats = saved(quality_model.with_statistics(documents(spark, sf_dir), sent_ids(labels)), "labelled-stats")
    model = quality_model.fit(stats, labels)
    return quality_model.good_documents(docs, model) if model.classes else docs


def line_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Texts lose their common lines; the character count follows where the table has one.

    A null text becomes an empty one; rows without an id keep their text; repeated rows lose the same lines; other columns
    go through under names of their own, so none can clash; an empty table stays empty.
    """
    other = [c for c in docs.columns if c not in ("doc_id", "text")]
    own = {c: f"_own{i}" for i, c in enumerate(other)}
    out = lines.dedup_lines(docs.select("doc_id", "text", *[F.col(f"`{c}`").alias(own[c]) for c in other]), other=tuple(own.values()))
    columns = {c: F.col(own[c]) for c in other} | {"doc_id": F.col("doc_id").cast(docs.schema["doc_id"].dataType), "text": F.col("kept_text")}
    if "n_chars" in own:
        columns["n_chars"] = F.when(F.col("n_dropped") > 0, F.length("kept_text")).otherwise(F.col(own["n_chars"])).cast(docs.schema["n_chars"].dataType)
    return out.select(*[columns[c].alias(c) for c in docs.columns])


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group stays, with its own columns; rows without an id or without words stay.

    The ids that go are sent to every task while they fit ``IDS_BYTES``, so texts are not shuffled; else they are joined.
    Repeated rows of an id that stays all stay: they are one document. Ties fall to the smallest id of a group.
    """
    gone = saved(neardup.near_duplicates(docs).where(~F.col("kept")).select("doc_id").distinct(), "duplicates")
    known = sent_ids(gone)
    if known is not None:
        return per_batch(docs, lambda batch: batch.filter(pa.array(~among(batch.column("doc_id"), known.value))), docs.schema)
    return docs.join(gone, "doc_id", "left_anti").select(*[F.col(f"`{c}`") for c in docs.columns])


def pack(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The training sequences themselves, ids included; a null or empty text gives its end id, a null id is kept, repeated
    rows are packed each, an empty table gives no sequence."""
    return packing.sequences(docs)


STAGES = [
    ("quality_rules", quality_rules),
    ("quality_classifier", quality_classifier),
    ("line_dedup", line_dedup),
    ("near_duplicates", near_duplicates),
    ("packing", pack),
]


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Apply the stages to ``documents``, each written and read again."""
    docs = documents(spark, sf_dir)
    base = f"{shared_dir(spark)}/pipeline-{uuid.uuid4().hex}"
    for k, (name, stage) in enumerate(STAGES):
        out = f"{base}/{k}-{name}"
        stage(spark, docs, sf_dir).write.parquet(out)
        docs = spark.read.parquet(out)
    return docs
