"""A corpus cleaned, mixed and written as token ids, stage by stage.

Each stage takes (spark, docs, sf_dir) and works on all that the stage before it kept. All but the last
return the columns of ``documents``.

language      documents without letters and undecided ones (no language with half of the share) go; others stay, also in unlearned languages
near_copies   of documents linked by fingerprints, the one of least doc_id stays
benchmark     contaminated documents go
mixture       every document is emitted as often as its source's target weight asks
token_ids     the mixture's token ids are written to shards and read back, one row a document
"""

from __future__ import annotations

from gapline.llm import decontam, langid, mixing, simhash, tokenstore
from gapline.llm.common import stored


def language(spark, docs, sf_dir):
    return langid.accepted(docs, langid.fit(docs))


def near_copies(spark, docs, sf_dir):
    return simhash.one_of_each(docs)


def benchmark(spark, docs, sf_dir):
    return decontam.clean(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"))


def mixture(spark, docs, sf_dir):
    return mixing.mixed(docs)


def token_ids(spark, docs, sf_dir):
    return tokenstore.token_table(docs)


STAGES = [("language", language), ("near_copies", near_copies), ("benchmark", benchmark), ("mixture", mixture), ("token_ids", token_ids)]

#: SQL can express neither the language model nor the fingerprints; the stages are tested against brute force.
ORACLE_SQL = None


def run(spark, sf_dir):
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES[:-1]:
        docs = stored(stage(spark, docs, sf_dir), f"stage-{name}")
    return STAGES[-1][1](spark, docs, sf_dir)
