"""The corpus pipeline: five stages over ``documents``, each written and read again as the next one's input.

Each stage works on all that its predecessor kept and returns the columns of documents; the
last returns the pieces of packed sequences.
"""

from __future__ import annotations

from blockfold.llm import decontam, langid, neardup, packing, quality
from blockfold.llm.common import materialise, table


def language(spark, docs, sf_dir):
    """Documents whose language is told stay; those too far from every centroid, or without a letter, go."""
    return langid.keep_known(docs, langid.fit(langid.learned_from(docs)))


def good(spark, docs, sf_dir):
    """Documents that look like label 1 stay."""
    return quality.keep_good(docs, table(spark, sf_dir, "labels"))


def distinct(spark, docs, sf_dir):
    """One document of each near-duplicate group stays: the one with the smallest id."""
    return neardup.keep_one(docs)


def clean(spark, docs, sf_dir):
    """Documents of whose words a twentieth or more lies inside windows of benchmark items go."""
    return decontam.decontaminate(docs, table(spark, sf_dir, "benchmark"))


def packed(spark, docs, sf_dir):
    """Pieces of sequences of at most 1024 tokens."""
    return packing.pack(docs)


STAGES = [
    ("language_id", language),
    ("quality_classifier", good),
    ("near_duplicates", distinct),
    ("benchmark_decontamination", clean),
    ("packing", packed),
]

#: SQL expresses neither the models nor the encoding; tests plant rows for stages 1, 3 and 4 and check that run()'s pieces are those of what stays.
ORACLE_SQL = None


def run(spark, sf_dir):
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES:
        docs = stage(spark, docs, sf_dir)
        if name != STAGES[-1][0]:
            docs = materialise(docs)
    return docs


def queries():
    return {"pipeline": run}


def oracle_sql():
    return {"pipeline": ORACLE_SQL} if ORACLE_SQL else {}
