"""A corpus pipeline of five stages: each gets the documents that the stage before it kept, as written to Parquet.

Toxic documents go; of each group of near duplicates one document stays; documents with benchmark passages go;
personal data is replaced by its kind; what is left is encoded as token ids.

Defined cases, by stage; each takes the columns of documents, whatever others there are, and all but the last return them:
- toxicity: a null or empty text gets the share of the label among examples without terms, or among all, and so stays, unless that is CUT or more.
- near duplicates: of equal or similar texts the document of the smallest doc_id stays, and if rows share that id all of them; texts without words are linked with nothing and stay.
- benchmark decontamination: null texts and those without words have no window and stay; without benchmark items all stay.
- personal data: a null text becomes an empty one; a text without spans is as it was.
- byte-level BPE: a null or empty text has no tokens and a row.
An empty table goes through all stages and gives an empty table.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from schema_digest.llm import byte_bpe, decontaminate, near_duplicates, pii, toxicity

STAGES = [
    ("toxicity", toxicity.remove_toxic),
    ("near duplicates", near_duplicates.remove_near_duplicates),
    ("benchmark decontamination", decontaminate.remove_contaminated),
    ("personal data", pii.redact),
    ("byte-level BPE", byte_bpe.encode_documents),
]

#: SQL can express neither the scores nor the token ids; tests/llm holds the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages on documents; what each but the last returns is written to the shared folder and read again."""
    import uuid

    from schema_digest.llm.frames import shared_folder

    folder = f"{shared_folder(spark)}/pipeline-{uuid.uuid4().hex}"
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for i, (_, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if i + 1 < len(STAGES):
            docs.write.parquet(f"{folder}/{i}")
            docs = spark.read.parquet(f"{folder}/{i}")
    return docs
