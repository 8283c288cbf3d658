"""The corpus pipeline: toxicity, exact dedup, near-dedup, decontamination, packing.

``STAGES`` names the stages in order.  Each takes (spark, docs, sf_dir) and returns a
DataFrame; all but the last return the columns of ``docs``.  Stage decisions:

* toxicity: documents that score 0.5 or more go;
* exact dedup: of equal texts the row of the smallest doc_id stays;
* near-dedup: of documents linked at similarity 0.8 or more on two-word shingles, over
  any number of links, the one of the smallest doc_id stays (the links of the near-dedup
  query, which find all that five-word shingles would and copies with more edits);
* decontamination: documents with one word in twenty or more inside benchmark windows go;
* packing: what is left is cut and packed in sequences of at most 2048 tokens; the
  result has their ids.

Defined results, from stage to stage: a null text is empty, scored as such, a copy of
other empty texts, linked with nothing, clean, and packed as its end id alone; a null
doc_id never stands for a group that has another id; rows that repeat doc_id and text
are one document from exact dedup on; texts of any length are read whole; without labels
nothing is toxic and without benchmark items nothing is contaminated; an empty table
gives an empty result; extra columns pass through all stages but the last, whatever
their names, which reads doc_id and text alone.

No SQL twin: learned scores, signatures and tokenizers cannot be stated in SQL; the
stages are tested against brute-force versions.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from netrecur.llm.common import stage, table
from netrecur.llm.decontamination import drop_contaminated
from netrecur.llm.encoders import public_path
from netrecur.llm.exact_dedup import drop_copies
from netrecur.llm.near_dedup import drop_near_duplicates
from netrecur.llm.packing import pack
from netrecur.llm.toxicity import drop_toxic


def toxicity(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return drop_toxic(docs, table(spark, sf_dir, "labels"))


def exact_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return drop_copies(docs)


def near_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return drop_near_duplicates(docs, size=2)


def decontamination(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return drop_contaminated(docs, table(spark, sf_dir, "benchmark"))


def best_fit_packing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return pack(docs, public_path("byte_bpe_50k.json"), end_id=0, capacity=2048)


STAGES = [("toxicity", toxicity), ("exact_dedup", exact_dedup), ("near_dedup", near_dedup), ("decontamination", decontamination), ("best_fit_packing", best_fit_packing)]

ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, step in STAGES[:-1]:
        docs = stage(step(spark, docs, sf_dir), name)
    return STAGES[-1][1](spark, docs, sf_dir)
