"""A training corpus from `documents`: quality rules, near-duplicates, repeated passages, packing."""

from __future__ import annotations

from setscout.llm import neardup, packing, quality, suffixes

STAGES = [
    ("quality rules", quality.keep_good),
    ("near-duplicate removal", neardup.keep_one),
    ("repeated passages", suffixes.cut_repeats),
    ("packing", packing.pack_stage),
]

#: SQL can express none of: the language model, the similarity of whole sets at this size, byte suffixes, the tokenizer.
ORACLE_SQL = None


def run(spark, sf_dir):
    """All stages over `documents`, each written to the shared checkpoint folder and read again as the next one's docs."""
    from setscout.llm.session import cut, table

    docs = table(spark, sf_dir, "documents")
    for _, stage in STAGES[:-1]:
        docs = cut(stage(spark, docs, sf_dir))
    return STAGES[-1][1](spark, docs, sf_dir)
