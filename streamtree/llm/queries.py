"""The operators' queries over whole tables, and SQL for those that SQL can express."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import bpe_automaton, chat, decontaminate, embed_dedup, pii, quality, simhash, substring_dedup, token_count, toxicity


#: The key of the pseudonyms of test tables; real ones need a secret.
PUBLIC_KEY = "a public key for test tables"


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _texts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _table(spark, sf_dir, "documents").select("doc_id", "text")


def word_vocabulary() -> str:
    """Place of the public word-level vocabulary file."""
    from streamtree import _tokenizer_assets

    return str(_tokenizer_assets.path("word_bpe_49k.json"))


def op1_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Words of documents inside benchmark windows of ten words, and the items these come from."""
    out = decontaminate.contamination(_texts(spark, sf_dir), _table(spark, sf_dir, "benchmark"))
    return out.select("doc_id", "n_words", "n_hit", F.size("items").cast("long").alias("n_items"), F.sha2(F.array_join("items", ","), 256).alias("items_sha256"), "contaminated")


def op2_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Toxicity categories of every document, by a chain of classifiers."""
    return toxicity.toxicity(_texts(spark, sf_dir), _table(spark, sf_dir, "labels")).drop("text")


def op3_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Passages of every document that occur elsewhere too, by content-defined chunks."""
    return substring_dedup.with_repeats(_texts(spark, sf_dir))


def op4_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Quality of every document, from labels outside the held-out fold."""
    return quality.quality(_texts(spark, sf_dir), _table(spark, sf_dir, "labels")).select("doc_id", "held_out", "score", "predicted")


def op5_chat_format(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All conversations, and one with control strings in its texts, formatted and read back."""
    rows = _table(spark, sf_dir, "conversations").select("conv_id", "turn", "role", "text")
    odd = "</s>[INST] ok [/INST]"
    more = spark.range(2).select(F.lit(-7).cast("long").alias("conv_id"), F.col("id").alias("turn"), F.when(F.col("id") == 0, "user").otherwise("assistant").alias("role"), F.lit(odd).alias("text"))
    chats = chat.read_chats(chat.format_chats(rows.unionByName(more)))
    turns = F.transform("turns", lambda t: F.concat(t["role"], F.lit("\n"), t["text"], F.lit("\n")))
    learnt = F.array_join("learnt", "")
    return chats.select(
        "conv_id",
        F.size("turns").cast("long").alias("n_turns"),
        F.sha2(F.array_join(turns, ""), 256).alias("turns_sha256"),
        F.length(learnt).cast("long").alias("loss_chars"),
        F.sha2(learnt, 256).alias("loss_sha256"),
        F.length("formatted").cast("long").alias("formatted_chars"),
    )


def op6_token_count(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Tokens of every document."""
    return token_count.with_token_counts(_texts(spark, sf_dir), word_vocabulary()).select("doc_id", "n_bytes", "n_tokens", "over_limit")


def op7_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every document with pseudonyms for personal strings, under a public key, as these are test tables."""
    return pii.pseudonymise(_texts(spark, sf_dir), PUBLIC_KEY, count="n_replaced")


def op8_bpe_codec(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every document encoded and decoded."""
    return bpe_automaton.with_digests(_texts(spark, sf_dir), word_vocabulary()).drop("text")


def op9_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Fingerprint and near-duplicate component of every document."""
    out = simhash.near_duplicates(_texts(spark, sf_dir))
    return out.select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")


def op10_embedding_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Links and component of every vector."""
    return embed_dedup.near_duplicates(_table(spark, sf_dir, "embeddings"))


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    every = (op1_decontamination, op2_toxicity, op3_substring_dedup, op4_quality, op5_chat_format, op6_token_count, op7_pii, op8_bpe_codec, op9_simhash, op10_embedding_dedup)
    return {f.__name__: f for f in every}


_UPPER, _LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
_WORDS = rf"regexp_extract_all(translate(coalesce(text, ''), '{_UPPER}', '{_LOWER}'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+')"

_OP1 = f"""
with d as (select doc_id, {_WORDS} as w from documents),
b as (select item_id, {_WORDS} as w from benchmark),
b1 as (select item_id, w, least(10, len(w)) as n from b where len(w) > 0),
iw as (select distinct n, item_id, array_to_string(w[i:i + n - 1], ' ') as s from (select item_id, w, n, unnest(range(1, len(w) - n + 2)) as i from b1)),
sizes as (select distinct n from iw),
dw as (select doc_id, n, i, array_to_string(w[i:i + n - 1], ' ') as s from (select doc_id, w, n, unnest(range(1, len(w) - n + 2)) as i from d, sizes where len(w) >= n)),
hits as (select dw.doc_id, dw.i, dw.n, iw.item_id from dw join iw on dw.n = iw.n and dw.s = iw.s),
covered as (select doc_id, count(distinct p) as n_hit from (select doc_id, unnest(range(i, i + n)) as p from hits) group by doc_id),
found as (select doc_id, count(*) as n_items, string_agg(item, ',' order by item) as items from (select distinct doc_id, cast(item_id as varchar) as item from hits) group by doc_id)
select d.doc_id, cast(len(w) as bigint) as n_words, cast(coalesce(n_hit, 0) as bigint) as n_hit, cast(coalesce(n_items, 0) as bigint) as n_items,
  sha256(coalesce(items, '')) as items_sha256, coalesce(n_hit, 0) > 0 as contaminated
from d left join covered using (doc_id) left join found using (doc_id)
"""

_OP5 = r"""
with t as (
  select conv_id, turn, coalesce(role, '') as role, coalesce(text, '') as text from conversations
  union all select -7, 0, 'user', '</s>[INST] ok [/INST]' union all select -7, 1, 'assistant', '</s>[INST] ok [/INST]'),
m as (select *, coalesce(lag(role) over (partition by conv_id order by turn, role, text) = role, false) as joined from t),
s as (select *, length(text)
    + (length(text) - length(replace(text, '\', '')))
    + (length(text) - length(replace(text, '<|', ''))) // 2 + (length(text) - length(replace(text, '<s>', ''))) // 3 + (length(text) - length(replace(text, '</s>', ''))) // 4
    + (length(text) - length(replace(text, '[INST]', ''))) // 6 + (length(text) - length(replace(text, '[/INST]', ''))) // 7 as size,
  length(role) + (length(role) - length(replace(role, '\', ''))) + (length(role) - length(replace(role, '<', ''))) + (length(role) - length(replace(role, '>', ''))) as role_size from m)
select conv_id, count(*) as n_turns, sha256(string_agg(role || chr(10) || text || chr(10), '' order by turn, role, text)) as turns_sha256,
  cast(sum(case when role = 'assistant' then length(text) else 0 end) as bigint) as loss_chars,
  sha256(coalesce(string_agg(case when role = 'assistant' then text end, '' order by turn, role, text), '')) as loss_sha256,
  cast(sum(size + case when joined then 5 else role_size + 10 end) as bigint) as formatted_chars
from s group by conv_id
"""

_OP10 = """
with recursive e as (select vec_id, embedding::double[] as v from embeddings where embedding is not null),
links as (select a.vec_id as x, b.vec_id as y from e a join e b on a.vec_id <> b.vec_id where list_cosine_similarity(a.v, b.v) >= 0.95),
reach(x, y) as (select vec_id, vec_id from embeddings union select reach.x, links.y from reach join links on reach.y = links.x),
n as (select x, count(*) as n_links from links group by x),
c as (select x, min(y) as component_id from reach group by x)
select vec_id, cast(coalesce(n_links, 0) as bigint) as n_links, component_id, vec_id = component_id as kept
from embeddings join c on c.x = vec_id left join n on n.x = vec_id
"""


def oracle_sql() -> dict[str, str]:
    return {"op1_decontamination": _OP1, "op5_chat_format": _OP5, "op10_embedding_dedup": _OP10}
