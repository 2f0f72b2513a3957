"""Registered queries of the training-data operators: thin digests of what the operators return."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import bpe, fingerprints, lines, mixing, packing, simhash, substring, toxicity, vectors, warc
from .common import documents, read


def tokenizer_path(name: str) -> str:
    from valuelink import _tokenizer_assets

    return _tokenizer_assets.path(name)


def fold_of(doc_id, folds: int):
    return F.crc32(doc_id.cast("string").cast("binary")) % folds


def op1_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack(read(spark, sf_dir, "documents"), tokenizer_path("word_bpe_49k.json"))


def op2_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read(spark, sf_dir, "documents")
    scored = toxicity.score(docs, toxicity.train(docs, read(spark, sf_dir, "labels")))
    return scored.select("doc_id", (fold_of(F.col("doc_id"), 5) == 0).alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))


def op3_fingerprints(spark: SparkSession, sf_dir: str) -> DataFrame:
    return fingerprints.edit_survival(read(spark, sf_dir, "documents"))


def op4_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return substring.remove_repeats(read(spark, sf_dir, "documents")).select("doc_id", "n_words", "n_removed", F.sha2("kept", 256).alias("kept_sha256"))


def op5_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return lines.drop_lines(read(spark, sf_dir, "documents")).select("doc_id", "n_lines", "n_dropped", F.sha2("kept", 256).alias("kept_sha256"))


def op6_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    near = simhash.near_classes(read(spark, sf_dir, "documents"))
    return near.select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")


def op7_vectors(spark: SparkSession, sf_dir: str) -> DataFrame:
    return vectors.near_vectors(read(spark, sf_dir, "embeddings"))


def op8_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    records = warc.read_archives(warc.write_archives(read(spark, sf_dir, "pages")))
    told = records.select(warc.page_of("record_id").alias("page_id"), "payload_bytes", F.col("payload_sha1").alias("payload_digest"), "record_type", warc.page_of("refers_to").alias("refers_to"), F.when(F.col("error").isNotNull(), F.raise_error("error")).alias("broken"))
    return told.where(F.col("broken").isNull()).drop("broken")


def op9_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    return bpe.round_trip(read(spark, sf_dir, "documents"), tokenizer_path("byte_bpe_50k.json"))


def op10_lm_score(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read(spark, sf_dir, "documents").select("doc_id", "text")
    held = fold_of(F.col("doc_id"), 7) == 2
    model, counts = mixing.train(documents(docs.where(~held)))
    scored = mixing.score(docs, model, counts)
    return scored.select("doc_id", held.alias("held_out"), "n_tokens", "n_known", F.lit(model.total).cast("long").alias("train_tokens"), "base_score", "score", "bits_per_byte")


QUERIES = {f.__name__: f for f in (op1_packing, op2_toxicity, op3_fingerprints, op4_substring_dedup, op5_line_dedup, op6_simhash, op7_vectors, op8_warc, op9_bpe, op10_lm_score)}

ORACLE_SQL = {
    "op5_line_dedup": r"""
with l as (select doc_id, pos, line,
    translate(trim(line, chr(32)||chr(9)||chr(10)||chr(11)||chr(12)||chr(13)), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') as key
  from (select doc_id, unnest(string_split(coalesce(text,''), chr(10))) as line, generate_subscripts(string_split(coalesce(text,''), chr(10)), 1) as pos from documents)),
r as (select key, max(doc_id) as keeper from l where length(key) >= 20 group by key having count(distinct doc_id) >= 3),
j as (select l.*, (r.key is not null and l.doc_id <> r.keeper) as gone from l left join r on l.key = r.key)
select doc_id, count(*)::bigint as n_lines, count(*) filter (where gone)::bigint as n_dropped,
  sha256(coalesce(string_agg(line, chr(10) order by pos) filter (where not gone), '')) as kept_sha256
from j group by doc_id""",
    "op4_substring_dedup": r"""
with t as (select doc_id, list_filter(regexp_split_to_array(coalesce(text,''), '[\x20\x09-\x0D]+'), lambda x: x <> '') as w from documents),
s as (select doc_id, w, unnest(range(1, len(w) - 48)) as pos from t where len(w) >= 50),
h as (select doc_id, pos, md5(array_to_string(w[pos:pos+49], ' ')) as h from s),
f as (select h, min(doc_id) as first_id from h group by h having min(doc_id) < max(doc_id)),
c as (select distinct h.doc_id, unnest(range(h.pos, h.pos + 50)) as p from h join f using (h) where h.doc_id > f.first_id),
e as (select doc_id, unnest(w) as word, generate_subscripts(w, 1) as p from t),
k as (select e.doc_id, string_agg(word, ' ' order by e.p) filter (where c.p is null) as kept, count(c.p) as n_removed from e left join c on e.doc_id = c.doc_id and e.p = c.p group by e.doc_id)
select t.doc_id, len(t.w)::bigint as n_words, coalesce(k.n_removed, 0)::bigint as n_removed, sha256(coalesce(k.kept, '')) as kept_sha256
from t left join k using (doc_id)""",
    "op7_vectors": """
with recursive v as (select vec_id, embedding::double[] as e from embeddings),
g as (select vec_id, e, sqrt(list_dot_product(e, e)) as n from v where len(e) > 0 and list_bool_and(list_transform(e, lambda x: x is not null and isfinite(x)))),
u as (select vec_id, list_transform(e, lambda x: x / n) as e from g where n > 0),
l as (select a.vec_id as a, b.vec_id as b from u a join u b on a.vec_id <> b.vec_id and list_dot_product(a.e, b.e) >= 0.9),
r(a, c) as (select vec_id, vec_id from v union select l.b, r.c from r join l on r.a = l.a where r.c < l.b),
m as (select a, min(c) as c from r group by a),
k as (select a, count(*) as n from l group by a)
select v.vec_id, coalesce(k.n, 0)::bigint as n_links, m.c as component_id, v.vec_id = m.c as kept from v left join k on k.a = v.vec_id left join m on m.a = v.vec_id""",
    "op8_warc": """
with p as (select page_id, encode(coalesce(html, '')) as b from pages),
h as (select page_id, octet_length(b)::bigint as n, sha1(b) as d from p),
r as (select d, n, max(page_id) as last_id from h where n >= 1000 group by d, n)
select h.page_id, h.n as payload_bytes, h.d as payload_digest,
  case when r.last_id is not null and r.last_id <> h.page_id then 'revisit' else 'response' end as record_type,
  case when r.last_id is not null and r.last_id <> h.page_id then r.last_id end as refers_to
from h left join r on h.d = r.d and h.n = r.n""",
}
