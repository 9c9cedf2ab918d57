"""Registered queries of the subpackage and their SQL; the entry module adds them."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from blockgraph.llm import chat, decontaminate, fingerprint, packing, quality, sentences, toxicity, training_order, warc
from blockgraph.llm.neardup import NearDupParams, near_duplicates
from blockgraph.storage import table

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
SQL: dict[str, str] = {}


def query(name: str, sql: str | None = None):
    def add(f):
        QUERIES[name] = f
        if sql:
            SQL[name] = sql
        return f

    return add


#: words of a text as the near-duplicate contract defines them, in DuckDB
_WORDS = r"""regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+')"""


def near_duplicate_sql(size: int, num: int, den: int, source: str = "documents") -> str:
    """CTEs that end in ``near(doc_id, n_shingles, component_id, kept)``."""
    return f"""w as (select doc_id, {_WORDS} as ws from {source}),
    s as (select doc_id, case when len(ws) = 0 then [] when len(ws) < {size} then [array_to_string(ws, ' ')]
        else list_distinct(list_transform(range(1, len(ws) - {size - 2}), lambda i: array_to_string(ws[i:i + {size - 1}], ' '))) end as sh from w),
    class as (select doc_id, len(sh) as n, md5(array_to_string(list_sort(sh), chr(10))) as k from s),
    rep as (select k, min(doc_id) as rep, any_value(n) as n from class where n > 0 group by k),
    g as (select rep, n, unnest(sh) as g from rep join s on s.doc_id = rep.rep),
    pair as (select a.rep as a, b.rep as b, count(*) as c, any_value(a.n) as na, any_value(b.n) as nb
        from g a join g b on a.g = b.g and a.rep < b.rep and {den} * least(a.n, b.n) >= {num} * greatest(a.n, b.n) group by 1, 2),
    link as (select a, b from pair where {den} * c >= {num} * (na + nb - c)),
    u as (select a, b from link union select b, a from link),
    r(v, l) using key (v) as (
        select distinct a, a from u
        union
        select u.b, min(r.l) from r join u on u.a = r.v join recurring.r o on o.v = u.b where r.l < o.l group by u.b),
    near as (select class.doc_id, class.n as n_shingles, case when class.n = 0 then class.doc_id else coalesce(r.l, rep.rep) end as component_id,
        class.doc_id = case when class.n = 0 then class.doc_id else coalesce(r.l, rep.rep) end as kept
        from class left join rep on rep.k = class.k and class.n > 0 left join r on r.v = rep.rep)"""


@query("op6_minhash_near_dedup", "with recursive " + near_duplicate_sql(4, 80, 100) + " select doc_id, cast(n_shingles as bigint) as n_shingles, component_id, kept from near")
def op6(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_duplicates(table(spark, sf_dir, "documents"), NearDupParams(shingle=4))


@query("op5_pu_toxicity")
def op5(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    model = toxicity.train(docs, table(spark, sf_dir, "labels"))
    held_out = ~toxicity.in_training_fold()
    return toxicity.score(docs, model).select("doc_id", held_out.alias("held_out"), "score", "predicted")


@query("op10_fingerprints")
def op10(spark: SparkSession, sf_dir: str) -> DataFrame:
    return fingerprint.edited_likeness(table(spark, sf_dir, "documents"))


def sentence_span_sql(sentences: int = 2, min_words: int = 25, wide: int = 24) -> str:
    """Sliding sentence spans in DuckDB, for texts without full-width stops."""
    ws, word = r"\x20\x09-\x0D", r"[^\x20\x09-\x0D]"
    inner = rf"{word}*[^\x20\x09-\x0D.!?][\x20\x09\x0B-\x0D]+"
    size = f"list_sum(list_transform(w, lambda x: greatest(1, octet_length(encode(x)) // {wide})))"
    return rf"""with d as (select doc_id, text, regexp_extract(text, '^[{ws}]*') as head from documents),
    c as (select doc_id, text, head, regexp_extract_all(text, '(?:{inner})*{word}+[{ws}]*') as ss from d),
    s as (select doc_id, i, s, regexp_extract_all(translate(s, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '{word}+') as w
        from (select doc_id, unnest(range(len(ss))) as i, unnest(ss) as s from c) q),
    n as (select doc_id, i, s, array_to_string(w, ' ') as words, {size} as size, sum({size}) over (partition by doc_id order by i) as upto, count(*) over (partition by doc_id) as m from s),
    f as (select a.doc_id, a.i as lo, min(b.i) as hi from n a join n b on a.doc_id = b.doc_id and b.i >= a.i + {sentences - 1} and b.upto >= a.upto - a.size + {min_words} group by all
        union select a.doc_id, max(b.i), a.i from n a join n b on a.doc_id = b.doc_id and b.i <= a.i - {sentences - 1} and a.upto >= b.upto - b.size + {min_words} group by a.doc_id, a.i),
    k as (select f.doc_id, lo, hi, string_agg(words, ' ' order by i) as span from f join n on n.doc_id = f.doc_id and i between lo and hi group by all),
    r as (select doc_id, lo, hi from k qualify row_number() over (partition by span order by doc_id, lo) > 1),
    x as (select distinct n.doc_id, i from n join r on n.doc_id = r.doc_id and i between lo and hi),
    g as (select n.doc_id, string_agg(case when x.i is null then s else '' end, '' order by n.i) as body, count(*) as sentences, count(x.i) as removed from n left join x on x.doc_id = n.doc_id and x.i = n.i group by 1)
    select c.doc_id, case when text is null then null else head || coalesce(body, '') end as text, cast(coalesce(sentences, 0) as int) as sentences, cast(coalesce(removed, 0) as int) as removed
    from c left join g using (doc_id)"""


@query("op8_sentence_span_dedup", sentence_span_sql())
def op8(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    return sentences.remove_repeated_spans(docs).select("doc_id", "text", F.col("_sentences").alias("sentences"), F.col("_removed").alias("removed"))


@query("op4_latent_decontamination")
def op4(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontaminate.contaminated(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


def vocabulary() -> str:
    """Path of the public vocabulary file that the queries use."""
    from blockgraph import _tokenizer_assets

    return str(_tokenizer_assets.path("byte_bpe_50k.json"))


@query("op7_retrieval_packing")
def op7(spark: SparkSession, sf_dir: str) -> DataFrame:
    pieces = packing.pack(table(spark, sf_dir, "documents"), packing.PackParams(vocabulary()))
    return pieces.select("doc_id", "start", "length", F.crc32("tokens").alias("ids_crc32"), "doc_tokens", "sequence_id", "offset")


@query("op9_training_order")
def op9(spark: SparkSession, sf_dir: str) -> DataFrame:
    p = training_order.OrderParams(vocabulary())
    manifest = training_order.write(table(spark, sf_dir, "documents"), p)
    return training_order.read(manifest, p).select("slot", "shard", "byte_offset", "doc_id", "seq_no", "length", F.crc32("ids").alias("ids_crc32"))


_BASE32 = """array_to_string(list_transform(range(32), lambda i: substr('ABCDEFGHIJKLMNOPQRSTUVWXYZ234567', 1 + (((
    (instr('0123456789abcdef', substr(h, 1 + (5 * i) // 4, 1)) - 1) * 16 + instr('0123456789abcdef', substr(h, 2 + (5 * i) // 4, 1)) - 1) >> (3 - (5 * i) % 4)) & 31), 1)), '')"""


@query(
    "op2_indexed_warc",
    f"""with b as (select page_id, coalesce(html, '') as html from pages), d as (select page_id, sha1(html) as h, octet_length(encode(html)) as n from b),
    f as (select h, min(page_id) as first from d group by h)
    select page_id, cast(n as bigint) as payload_bytes, {_BASE32.replace('(h,', '(d.h,')} as payload_digest,
        case when page_id = first then 'response' else 'revisit' end as record_type, case when page_id <> first then first end as refers_to
    from d join f using (h)""",
)
def op2(spark: SparkSession, sf_dir: str) -> DataFrame:
    index = warc.write_archives(table(spark, sf_dir, "pages"))
    return warc.read_records(index).select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to")


@query("op1_ordinal_quality")
def op1(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    ratings = table(spark, sf_dir, "labels").select("doc_id", F.col("quality").alias("grade"))
    return quality.grade(docs, quality.train(docs, ratings))


@query("op3_chat_role_repair")
def op3(spark: SparkSession, sf_dir: str) -> DataFrame:
    return chat.format_conversations(table(spark, sf_dir, "conversations"))
