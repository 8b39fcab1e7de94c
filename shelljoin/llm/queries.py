"""The thin queries opN_<name> of the ten operators, and their SQL."""

from __future__ import annotations

from pathlib import Path

from shelljoin import _tokenizer_assets
from pyspark.sql import functions as F

from . import blockann, bytebpe, katz, langid, maxscore, neardup, packing, secretscan, sharding, suffixdedup
from .common import remainder, table

SHARDS = [f"shard-{i:02d}" for i in range(64)]


def _every_50th(df):
    return df.filter(F.col("vec_id") % 50 == 0)


def op1_maxscore_topk(spark, sf_dir):
    e = table(spark, sf_dir, "embeddings")
    return maxscore.topk(e, _every_50th(e), k=5, scale=256.0)


OP1_SQL = """
WITH q AS (SELECT vec_id, [CAST(floor(256 * CAST(x AS DOUBLE)) AS BIGINT) for x in embedding] AS v FROM embeddings),
s AS (SELECT a.vec_id AS query_id, b.vec_id,
        CAST(list_sum([a.v[i] * b.v[i] for i in range(1, len(a.v) + 1)]) AS BIGINT) AS score
      FROM q a JOIN q b ON a.vec_id % 50 = 0 AND a.vec_id <> b.vec_id)
SELECT query_id, CAST(rank AS INTEGER) AS rank, vec_id, score FROM (
  SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS rank FROM s)
WHERE rank <= 5
"""


def op2_rank_profiles(spark, sf_dir):
    """A null id is held out."""
    docs = table(spark, sf_dir, "documents").select("doc_id", "text", "lang").withColumn("held_out", F.coalesce(remainder(F.col("doc_id"), 4) == 2, F.lit(True)))
    profiles = langid.train(docs.filter(~F.col("held_out")))
    return langid.classify(docs.select("doc_id", "held_out", "text"), profiles).drop("text")


def op3_tensored_minhash(spark, sf_dir):
    return neardup.groups(table(spark, sf_dir, "documents"))


def _of_kinds(*kinds):
    return lambda s: s.kind.isin(*kinds)


def op4_automaton_secrets(spark, sf_dir):
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    found = secretscan.scan(docs).drop("text")
    base = [r.kind for r in secretscan.BASE_RULES]
    listed = lambda spans: F.array_join(F.transform(spans, lambda s: F.concat_ws(":", s.kind, s.start.cast("string"), s.stop.cast("string"))), ",")
    return found.select(
        "doc_id",
        *[F.size(F.filter("secrets", _of_kinds(k))).cast("long").alias(f"n_{k}") for k in base],
        F.sha2(listed(F.filter("secrets", _of_kinds(*base))), 256).alias("base_sha256"),
        listed(F.col("secrets")).alias("spans"),
    )


def op5_block_nearest(spark, sf_dir):
    e = table(spark, sf_dir, "embeddings")
    return blockann.nearest(e, _every_50th(e), k=5)


def op6_permutation_shards(spark, sf_dir):
    docs = table(spark, sf_dir, "documents").select("doc_id")
    return sharding.place(docs, "doc_id", SHARDS).select("doc_id", "slot", "shard")


def op6_sql() -> str:
    owners = ",".join(map(str, sharding.lookup_table(SHARDS).tolist()))
    return f"""
WITH k AS (SELECT doc_id, CAST('0x' || substr(md5(CAST(doc_id AS VARCHAR)), 1, 12) AS BIGINT) % {sharding.TABLE_SIZE} AS slot FROM documents),
t AS (SELECT unnest(range({sharding.TABLE_SIZE})) AS slot, unnest([{owners}]) AS owner)
SELECT doc_id, k.slot, 'shard-' || lpad(CAST(owner AS VARCHAR), 2, '0') AS shard FROM k JOIN t ON k.slot = t.slot
"""


def op7_word_shuffle_bpe(spark, sf_dir, ranks=None):
    docs = table(spark, sf_dir, "documents")
    return bytebpe.encode(docs, vocabulary(ranks or "byte_bpe_50k.tiktoken"), _tokenizer_assets.PATTERN, digest=True)


def op8_katz_scores(spark, sf_dir):
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    return katz.scores(docs.withColumn("train", remainder(F.col("doc_id"), 10) != 0))


def op9_column_suffixes(spark, sf_dir):
    return suffixdedup.spans(table(spark, sf_dir, "documents")).drop("removed", "text_sha256")


def op10_complement_packing(spark, sf_dir, words=None):
    return packing.pack(table(spark, sf_dir, "documents"), vocabulary(words or "word_bpe_49k.json"))


def vocabulary(name: str) -> bytes:
    """The bytes of a public vocabulary file; a name without folder is looked up."""
    return Path(name if "/" in name else _tokenizer_assets.path(name)).read_bytes()


QUERIES = {f.__name__: f for f in (op1_maxscore_topk, op2_rank_profiles, op3_tensored_minhash, op4_automaton_secrets, op5_block_nearest, op6_permutation_shards, op7_word_shuffle_bpe, op8_katz_scores, op9_column_suffixes, op10_complement_packing)}


def oracle_sql() -> dict[str, str]:
    return {"op1_maxscore_topk": OP1_SQL, "op6_permutation_shards": op6_sql()}
