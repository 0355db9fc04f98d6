"""The corpus pipeline: five stages, each over all that the stage before kept.

Every stage takes (spark, docs, sf_dir) and returns a DataFrame that the runner
writes as Parquet and reads again as the next stage's docs.  All but the last
return the columns of ``documents``.
"""

from __future__ import annotations

from pyspark.sql import functions as F

from coherence.llm import bpe, common, decontam, line_dedup, minhash, toxicity


def drop_toxic(spark, docs, sf_dir):
    """Documents that the toxicity models reject go."""
    return toxicity.drop_toxic(docs, common.load(spark, sf_dir, "documents"), common.load(spark, sf_dir, "labels"))


def drop_repeated_lines(spark, docs, sf_dir):
    """Repeated lines go, and with them documents that have nothing but repeated lines; n_chars follows the text."""
    out = line_dedup.drop_repeats(docs, drop_emptied=True)
    return out.select(*[F.char_length("text").cast(out.schema[c].dataType).alias(c) if c == "n_chars" else c for c in out.columns])


def drop_near_duplicates(spark, docs, sf_dir):
    """One document of each near-duplicate group stays.

    Cutting repeated lines leaves of a near copy only what is its own, so documents are also compared by the texts
    they had before: those in ``documents`` of which the text here has some lines and no others.
    """
    whole = common.load(spark, sf_dir, "documents").where("doc_id is not null and text is not null").select("doc_id", F.col("text").alias("whole"))
    hashes = whole.select("doc_id", F.xxhash64("whole").alias("w"))
    changed = common.table(
        docs.where("doc_id is not null and text is not null").select("doc_id", F.xxhash64("text").alias("t")).join(hashes, "doc_id").where("t <> w").select("doc_id").distinct(),
        "pipeline-cut",
    )
    changed = common.small(changed)
    own = docs.select("doc_id", "text").join(changed, "doc_id", "left_semi").where(F.trim("text") != "")
    parts = F.array_except(F.split("text", "\n", -1), F.split("whole", "\n", -1))
    before = own.join(whole.join(changed, "doc_id", "left_semi"), "doc_id").where(F.size(parts) == 0).select("doc_id", F.col("whole").alias("text"))
    before = common.table(before, "pipeline-before")  # read in every round of the search
    out = minhash.one_of_each(docs, also=before)
    common.release(before)
    return out


def drop_benchmark(spark, docs, sf_dir):
    """Documents that hold a benchmark item go."""
    return decontam.drop_contaminated(docs, common.load(spark, sf_dir, "benchmark"))


def tokenize(spark, docs, sf_dir):
    """Byte-level BPE tokens of what is left."""
    return bpe.encode(docs)


STAGES = [
    ("toxicity", drop_toxic),
    ("line_dedup", drop_repeated_lines),
    ("minhash", drop_near_duplicates),
    ("decontam", drop_benchmark),
    ("bpe", tokenize),
]

#: No stage but line dedup is SQL-expressible; the stages are tested against brute force.
ORACLE_SQL = None


def run(spark, sf_dir):
    """Apply the stages to ``documents``."""
    docs = common.load(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = common.table(stage(spark, docs, sf_dir), f"pipeline-{name}")
    return STAGES[-1][1](spark, docs, sf_dir)
