"""The ten operators as queries over whole tables, and their SQL where SQL can express them."""

from __future__ import annotations

from collections.abc import Callable

from offlang import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from offlang.llm import epsgrid, mixing, pieces, quality, secrets, simhash, substrings, topk, urls, warc
from offlang.storage import shared_dir

URL_RULES = {"com/": "allow", "example.com/en/": "block", "www.example.com/en/": "allow", "net/es/": "block", "net/fr/": "block"}


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op1_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Archive every page, then read the archives back."""
    path = shared_dir(spark, "warc") + "/archives"
    warc.write_archives(_table(spark, sf_dir, "pages"), path, min_bytes=0)
    return warc.read_archives(spark, path).select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to")


def op2_pieces(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Encode and decode every text."""
    model = pieces.load_model(spark, _tokenizer_assets.path("piece_bpe_32k.model"))
    done = pieces.encode_documents(_table(spark, sf_dir, "documents"), model, decode=True)
    ids = F.array_join(F.col("ids").cast("array<string>"), " ")
    return done.select("doc_id", F.size("ids").cast("long").alias("n_tokens"), F.sha2(ids, 256).alias("ids_sha256"), F.sha2(F.col("decoded"), 256).alias("decoded_sha256"))


def op3_substrings(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Remove repeated spans of sentences from every text."""
    return substrings.remove_repeats(_table(spark, sf_dir, "documents"), stretch=1)


def op4_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Fit on the labelled rows outside the held-out third, score every text."""
    docs = _table(spark, sf_dir, "documents")
    scored = quality.Classifier.fit(docs, _table(spark, sf_dir, "labels")).score(docs, ["doc_id"])
    third = F.crc32(F.col("doc_id").cast("string")) % 3
    return scored.select("doc_id", F.coalesce(third == 1, F.lit(False)).alias("held_out"), F.col("__score").alias("score"), (F.col("__score") >= 0.5).cast("int").alias("predicted"))


def op5_urls(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Judge every url by the given rules, else by rules mined from the labelled pages."""
    pages = _table(spark, sf_dir, "pages").select("page_id", "url")
    mined = urls.mine_rules(urls.label_baskets(pages, _table(spark, sf_dir, "labels")))
    return urls.judge(pages, URL_RULES, mined).select("page_id", "host", "path", "rule", "verdict", "mined_rule", "confidence")


def op6_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Mix all sources to weights 1, 2, 3, repeating."""
    return mixing.mix(_table(spark, sf_dir, "documents")).select("doc_id", "size", "source_size", "target", "taken")


def op7_topk(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The 20 best of all rows for each row whose id is divisible by 20."""
    return topk.top_k(_table(spark, sf_dir, "embeddings"), F.col("vec_id") % 20 == 0)


def op8_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Fingerprint every text and name its near-duplicate component."""
    found = simhash.near_duplicates(_table(spark, sf_dir, "documents"))
    return found.select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), F.col("component").alias("component_id"))


def op9_secrets(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Scan every text."""
    found = secrets.find_secrets(_table(spark, sf_dir, "documents"))
    count = lambda kind: F.size(F.filter("base", lambda x: x["kind"] == kind)).cast("long").alias(f"n_{kind}")
    return found.select("doc_id", count("assign"), count("access"), count("hex"), F.sha2(secrets.joined(F.col("base")), 256).alias("base_sha256"), secrets.joined(F.concat("base", "random")).alias("spans"))


def op10_epsgrid(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Link all vectors of cosine 0.95 or more."""
    return epsgrid.near_duplicates(_table(spark, sf_dir, "embeddings"))


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {f.__name__: f for f in (op1_warc, op2_pieces, op3_substrings, op4_quality, op5_urls, op6_mixing, op7_topk, op8_simhash, op9_secrets, op10_epsgrid)}


FINITE = "embedding is not null and len(list_filter(embedding, lambda x: x is null or not isfinite(x::double))) = 0"

TOPK_SQL = f"""with v as (select vec_id, list_transform(embedding, lambda x: floor(64 * x::double)) as v from embeddings where {FINITE}),
  s as (select q.vec_id as query_id, c.vec_id, list_dot_product(q.v, c.v)::bigint as score from v q join v c on q.vec_id <> c.vec_id where q.vec_id % 20 = 0)
  select query_id, rank::int as rank, vec_id, score from (select *, row_number() over (partition by query_id order by score desc, vec_id) as rank from s) where rank <= 20"""

EPSGRID_SQL = f"""with recursive v as (select vec_id, list_transform(embedding, lambda x: x::double) as v from embeddings where {FINITE}),
  e as (select a.vec_id as a, b.vec_id as b from v a join v b on a.vec_id <> b.vec_id where list_cosine_similarity(a.v, b.v) >= 0.95),
  r(a, b) as (select vec_id, vec_id from v union select r.a, e.b from r join e on r.b = e.a),
  c as (select a, min(b) as least from r group by 1), n as (select a, count(*) as n from e group by 1)
  select m.vec_id, coalesce(n.n, 0) as n_links, coalesce(c.least, m.vec_id) as component_id, coalesce(c.least, m.vec_id) = m.vec_id as kept
  from embeddings m left join c on c.a = m.vec_id left join n on n.a = m.vec_id"""

MIXING_SQL = r"""with d as (select doc_id, source, len(regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+'))::bigint as size,
    ('0x' || substr(md5(concat_ws('|', '42', coalesce(doc_id::varchar, ''), md5(coalesce(text, '')))), 1, 13))::bigint as draw from documents),
  x as (select *, floor(ln(1.0::double + size) * 1048576)::bigint as length from d),
  g as (select source, sum(size)::bigint as source_size, sum(size::hugeint * length)::double as moment, min(length) filter (size > 0) as short, max(length) filter (size > 0) as long from x group by 1),
  w as (select *, [1, 2, 3][((row_number() over (order by source is null, source) - 1) % 3 + 1)::int] as weight from g),
  l as (select *, row_number() over f as place, (sum(source_size) over () - coalesce(sum(3 * source_size) over (f rows between unbounded preceding and 1 preceding), 0))::double / sum(weight) over (f rows between current row and unbounded following) as level
    from w window f as (order by source_size / weight, source is null, source)),
  k as (select level from l where level * weight <= 3 * source_size order by place limit 1),
  t as (select l.source, source_size, coalesce(least(source_size * 3.0::double, (select level from k) * weight), 0.0::double) as target,
    case when source_size > 0 then moment / source_size else 0 end as middle, short, long from l),
  p as (select *, case when source_size > 0 then floor(target / source_size) else 0 end::bigint as whole from t),
  q as (select *, greatest(target - whole * source_size, 0.0::double) as rest, greatest(long - middle, middle - short) as reach from p),
  c as (select x.*, source_size, target, whole, rest, rest / nullif(source_size, 0) as part, case when reach > 0 then greatest(-1.0::double, least(1.0::double, (length - middle) / reach)) else 0.0::double end as lean from x join q on x.source is not distinct from q.source),
  o as (select *, part + part * (1 - part) * 0.5::double * lean as chance, (draw + 0.5::double) / 4503599627370496.0::double as u from c),
  r as (select *, case when size > 0 and part > 0 and part < 1 then ln(u) - ln(1 - u) - ln(chance) + ln(1 - chance) end as rank from o),
  y as (select *, sum(case when rank is not null then size end) over (partition by source order by rank nulls last, draw, doc_id, size rows unbounded preceding) as upto from r)
  select doc_id, size, source_size, target, (size * (whole + case when rank is not null and 2 * upto - size <= 2 * rest then 1 else 0 end))::bigint as taken from y"""


def oracle_sql() -> dict[str, str]:
    """SQL twins; hashes, trained models, archives and mined rules have none and are tested by brute force."""
    return {"op6_mixing": MIXING_SQL, "op7_topk": TOPK_SQL, "op10_epsgrid": EPSGRID_SQL}
