"""Corpus pipeline: language ID, near-duplicate removal, pseudonyms, mixing, packing."""
from hopcore.llm.language import stage_language
from hopcore.llm.mixing import stage_mix
from hopcore.llm.neardup import stage_neardup
from hopcore.llm.packing import stage_pack
from hopcore.llm.pii import stage_pii
from hopcore.runtime import shared_folder

STAGES = [("language", stage_language), ("near_duplicates", stage_neardup), ("pseudonyms", stage_pii), ("mixing", stage_mix), ("packing", stage_pack)]
ORACLE_SQL = None  # language, candidates and tokens are beyond SQL; tested against brute force


def run(spark, sf_dir):
    """Applies the stages to documents; each result is written as Parquet in the shared folder and read again."""
    docs, base = spark.read.parquet(f"{sf_dir}/documents.parquet"), shared_folder(spark)
    for name, stage in STAGES:
        stage(spark, docs, sf_dir).write.mode("overwrite").parquet(f"{base}/{name}")
        docs = spark.read.parquet(f"{base}/{name}")
    return docs
