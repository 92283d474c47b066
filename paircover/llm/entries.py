"""The queries of the training-data operators, with production parameters over whole tables, and their SQL."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import bwt_dedup, chat_snapshots, decontaminate, line_align, nbest_pieces, partenum, pii_disclosure, quality_list, url_filter, zip_warc
from .common import read_table

#: The rules that the query judges by.
URL_RULES = (("block", "com", "/en/"), ("allow", "example.com", "/en/7"), ("allow", "net", "/de/"), ("block", "example.net", "/de/8"), ("block", "org", "/es/"))


def op1_decontaminate(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontaminate.find_leaks(read_table(spark, sf_dir, "documents", "doc_id", "text"), read_table(spark, sf_dir, "benchmark", "item_id", "text"))


def op2_bwt_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return bwt_dedup.remove_repeats(read_table(spark, sf_dir, "documents", "doc_id", "text")).drop("kept")


def op3_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read_table(spark, sf_dir, "documents", "doc_id", "text")
    judged = quality_list.judge(docs, read_table(spark, sf_dir, "labels", "doc_id", "quality"))
    return judged.select("doc_id", *quality_list.COUNTS, "base_failed", "kept")


def op4_pii_disclosure(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pii_disclosure.digest(pii_disclosure.find(read_table(spark, sf_dir, "documents", "doc_id", "text"), support=1, context="document"))


def op5_zip_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    records = zip_warc.round_trip(spark, read_table(spark, sf_dir, "pages", "page_id", "url", "html"))
    return records.select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to")


def op6_chat_snapshots(spark: SparkSession, sf_dir: str) -> DataFrame:
    return chat_snapshots.format_chats(read_table(spark, sf_dir, "conversations", "conv_id", "turn", "role", "text"))


def op7_url_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    judged = url_filter.judge(read_table(spark, sf_dir, "pages", "page_id", "url"), URL_RULES)
    return judged.select("page_id", "host", "path", "rule", "verdict")


def op8_partenum_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return partenum.link_components(read_table(spark, sf_dir, "documents", "doc_id", "text"), width=4, per=85)


def op9_line_align(spark: SparkSession, sf_dir: str) -> DataFrame:
    trimmed = line_align.dedup_lines(read_table(spark, sf_dir, "documents", "doc_id", "text"))
    return trimmed.select("doc_id", "n_lines", "n_removed", "n_words_left", F.sha2("text", 256).alias("kept_sha256"))


def op10_nbest_pieces(spark: SparkSession, sf_dir: str) -> DataFrame:
    return nbest_pieces.encode(read_table(spark, sf_dir, "documents", "doc_id", "text"))


def queries() -> dict:
    found = {f.__name__: f for f in (op1_decontaminate, op2_bwt_dedup, op3_quality_rules, op4_pii_disclosure, op5_zip_warc, op6_chat_snapshots, op7_url_filter, op8_partenum_join, op9_line_align, op10_nbest_pieces)}
    return found


#: SQL twins of the operators that SQL can express over whole tables.
SQL = {
    "op5_zip_warc": """
        with p as (select page_id, coalesce(html, '') h from pages), d as (select *, sha1(h) x, max(page_id) over (partition by h) m from p)
        select page_id, cast(octet_length(encode(h)) as bigint) payload_bytes,
            array_to_string(list_transform(range(32), lambda i: substr('ABCDEFGHIJKLMNOPQRSTUVWXYZ234567', cast(1 + ((('0x' || substr(x, 5 * (i // 4) + 1, 5))::bigint >> (15 - 5 * (i % 4))) & 31) as bigint), 1)), '') payload_digest,
            case when page_id < m then 'revisit' else 'response' end record_type, case when page_id < m then m end refers_to from d""",
    "op6_chat_snapshots": """
        with t as (select conv_id, row_number() over (partition by conv_id order by turn nulls first, role nulls first, text nulls first) n, role, text from conversations),
        r as (select conv_id, n, md5(concat_ws(chr(31), n, role is null, coalesce(role, ''), text is null, coalesce(text, ''))) x,
            '<|im_start|>' || replace(coalesce(role, 'user'), '<|', '< |') || chr(10) || replace(coalesce(text, ''), '<|', '< |') || '<|im_end|>' || chr(10) y from t),
        p as (select conv_id, n, string_agg(x, '') over (partition by conv_id order by n rows between unbounded preceding and current row) s, max(n) over (partition by conv_id) last from r),
        f as (select s, min(conv_id) conv_id, max(n) n, count(*) n_copies from p where n = last group by s)
        select f.conv_id, cast(f.n as bigint) n_turns, n_copies, (select string_agg(y, '' order by r.n) from r where r.conv_id = f.conv_id) rendered
        from f where f.s not in (select s from p where n < last)""",
    "op8_partenum_join": """
        with recursive w as (select doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') ws from documents),
        g as (select doc_id, case when len(ws) = 0 then [] when len(ws) < 4 then [array_to_string(ws, ' ')] else list_distinct(list_transform(range(1, len(ws) - 2), lambda i: array_to_string(ws[i:i + 3], ' '))) end sh from w),
        s as (select doc_id, len(sh) n, unnest(sh) x from g),
        e as (select a.doc_id a, b.doc_id b from s a join s b on a.x = b.x and a.doc_id <> b.doc_id group by a.doc_id, b.doc_id, a.n, b.n having 100 * count(*) >= 85 * (a.n + b.n - count(*))),
        c as (select doc_id a, doc_id b from documents union select c.a, e.b from c join e on c.b = e.a)
        select g.doc_id, cast(len(sh) as bigint) n_shingles, m component_id from g join (select a, min(b) m from c group by a) on a = g.doc_id""",
}


def oracle_sql() -> dict[str, str]:
    return dict(SQL)
