"""From raw documents to token files: five stages, each an operator of tilecube.llm.

Language ID drops documents whose language is rejected; near-dedup keeps one document of each group; decontamination drops
documents that hold a window of a benchmark item; mixing puts all documents into the order in which
the target weights hold as long as each source lasts; token output writes the ids in that order and returns what the files say of each document.

Every stage's result is written to the shared folder and read again as the next one's documents. The order of the mix is that of the
rows in the written files, from which token output takes it.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from tilecube.llm import decontamination, language_id, mixing, near_dedup, token_output
from tilecube.llm.common import shared_dir, table, written, written_order

TOKENIZER = "byte_bpe_50k.json"
#: An eighth of what token output keeps where it runs alone: workers keep it into the next stage that they serve, and here the executors
#: still have memory of the stages before.
CACHED = token_output.CACHED // 8


def keep_known_language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Null texts, empty ones and those without a letter are rejected, hence go; equal rows share their fate; an empty table gives one. Without labels every row goes."""
    return language_id.accepted(docs, language_id.learn(docs))


def keep_one_of_each_group(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The smallest id of a group stays. Texts without words and rows without an id stay; of rows with the same id and text one stays; an empty table gives one."""
    return near_dedup.representatives(docs)


def keep_clean_of_benchmarks(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """A row goes by its own text, also where ids are null or repeated; null and empty texts stay; without benchmark items all stay."""
    return decontamination.clean_only(docs, table(spark, sf_dir, "benchmark"))


def keep_the_mix(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Every row stays, null sources as one source, repeated rows beside each other; an empty table gives one. Rows are in the order of their slots."""
    return mixing.mixed(docs)


def write_token_files(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The files are in the order of the given table's rows, of which `mix_start` is the place in the stream of ids; `start` is the place by ascending id.

    One row for each row: null and empty texts have the end id alone, for `start` a null id comes first, equal ids each keep a place; an empty
    table gives no rows. The table must be read from files, as the order is theirs.
    """
    from tilecube import _tokenizer_assets

    path = shared_dir(spark, "tokens")
    token_output.write_tokens(docs, path, _tokenizer_assets.path(TOKENIZER), keep=("lang", "source"), order=written_order(), cached=CACHED)
    return token_output.starts_by_id(token_output.token_digests(spark, path, keep=("lang", "source")), "mix_start")


STAGES = [
    ("language_id", keep_known_language),
    ("near_dedup", keep_one_of_each_group),
    ("decontamination", keep_clean_of_benchmarks),
    ("mixing", keep_the_mix),
    ("token_output", write_token_files),
]
#: SQL can't express compression, sketches or byte-pair merges; tests compare with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = written(stage(spark, docs, sf_dir), name)
    return STAGES[-1][1](spark, docs, sf_dir)
