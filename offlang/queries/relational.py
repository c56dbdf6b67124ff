"""The engine surface: scans, joins, aggregates, windows, sets, subqueries and functions.

These run one SQL text on both engines; the plans, not the texts, are what differs.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from offlang.functions import table
from offlang.queries import fixtures as fx
from offlang.storage import shared_dir

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
Q: dict = {}
SQL: dict[str, str] = {}


def both(name: str, sql: str, twin: str | None = None) -> None:
    """A query of one SQL text (``twin``: DuckDB's spelling where it differs)."""

    def run(s, d, sql=sql) -> DataFrame:
        used = {t: table(s, d, t) for t in TABLES if "{" + t + "}" in sql}
        return s.sql(sql, **used)

    Q[name] = run
    text = twin or sql
    for t in TABLES:
        text = text.replace("{" + t + "}", t)
    SQL[name] = text


both("rel_scan_pruned", "select doc_id, n_chars from {documents} where lang = 'en'")
both("rel_filter_predicates", "select l_orderkey, l_linenumber, case when l_quantity > 25 then 'large' else 'small' end as size from {lineitem} where l_quantity between 10 and 40 and l_returnflag in ('A', 'R') and l_linestatus like 'F%' and not (l_discount is not distinct from null)")
both("rel_join_broadcast", "select n_name, count(*) as n from {customer} join {nation} on c_nationkey = n_nationkey group by n_name")
both("rel_join_sortmerge", "select /*+ merge(o) */ o_orderkey, count(*) as n from {orders} o join {lineitem} l on o_orderkey = l_orderkey group by o_orderkey", "select o_orderkey, count(*) as n from orders join lineitem on o_orderkey = l_orderkey group by o_orderkey")
both("rel_join_shufflehash", "select /*+ shuffle_hash(p) */ p_partkey, count(*) as n from {part} p join {lineitem} l on p_partkey = l_partkey group by p_partkey", "select p_partkey, count(*) as n from part join lineitem on p_partkey = l_partkey group by p_partkey")
both("rel_join_left", "select d.doc_id, l.toxic from {documents} d left join {labels} l on d.doc_id = l.doc_id")
both("rel_join_right", "select l.doc_id, d.n_chars from {documents} d right join {labels} l on d.doc_id = l.doc_id")
both("rel_join_full", "select d.doc_id, e.vec_id from {documents} d full join {embeddings} e on d.doc_id = e.vec_id + 700")
both("rel_join_semi", "select doc_id from {documents} d where exists (select 1 from {labels} l where l.doc_id = d.doc_id)")
both("rel_join_anti", "select doc_id from {documents} d where not exists (select 1 from {labels} l where l.doc_id = d.doc_id)")
both("rel_join_cross_small", "select a.r_name, b.r_name as other from {region} a cross join {region} b")
both("rel_join_theta", "select a.n_nationkey, b.n_nationkey as other from {nation} a join {nation} b on a.n_nationkey < b.n_nationkey and a.n_regionkey = b.n_regionkey")
# Spark loses the order of a lateral ORDER BY .. LIMIT whose column is not put out, and ranks rows as they come: the rank is spelt out.
both("rel_join_lateral_topk", "select c_custkey, o_orderkey from (select distinct c_custkey from {customer}) c, lateral (select o_orderkey from (select o_custkey, o_orderkey, row_number() over (partition by o_custkey order by o_totalprice desc, o_orderkey) as r from {orders} join {customer} k on k.c_custkey = o_custkey) o where o.o_custkey = c.c_custkey and r <= 3)", "select c_custkey, o_orderkey from (select o_custkey as c_custkey, o_orderkey, row_number() over (partition by o_custkey order by o_totalprice desc, o_orderkey) as r from orders join customer on c_custkey = o_custkey) where r <= 3")
both("rel_agg_basic", "select l_returnflag, l_linestatus, count(*) as n, cast(round(sum(l_quantity), 2) as double) as qty, round(avg(l_extendedprice), 4) as price from {lineitem} group by 1, 2")
both("rel_agg_distinct", "select event_type, count(distinct user_id) as n_users from {events} group by event_type")
both("rel_agg_filter", "select user_id, count(*) filter (where event_type = 'error') as n_errors from {events} group by user_id")
both("rel_agg_having", "select user_id, count(*) as n from {events} group by user_id having count(*) > 60")
GROUPING = "select lang, quality, toxic, grouping(lang) + 0 as g1, grouping(toxic) + 0 as g3, count(*) as n from {{documents}} d join {{labels}} l on d.doc_id = l.doc_id group by {}"
both("rel_rollup", GROUPING.format("rollup (lang, quality, toxic)"))
both("rel_cube", GROUPING.format("cube (lang, quality, toxic)"))
both("rel_grouping_sets", GROUPING.format("grouping sets ((lang, quality, toxic), (lang), ())"))
both("rel_pivot", "select * from (select cast(cast(ts as date) as string) as day, event_type from {events}) pivot (count(*) for event_type in ('error' as errors, 'purchase' as purchases))", "select cast(ts::date as varchar) as day, nullif(count_if(event_type = 'error'), 0) as errors, nullif(count_if(event_type = 'purchase'), 0) as purchases from events group by 1")
both("rel_percentiles", "select l_returnflag, round(percentile(l_quantity, 0.5), 6) as p50, round(percentile(l_quantity, 0.9), 6) as p90 from {lineitem} group by 1", "select l_returnflag, round(quantile_cont(l_quantity, 0.5), 6) as p50, round(quantile_cont(l_quantity, 0.9), 6) as p90 from lineitem group by 1")
both("rel_listagg_sorted", "select user_id, listagg(event_type, ',') within group (order by event_type) as kinds from {events} group by user_id", "select user_id, string_agg(event_type, ',' order by event_type) as kinds from events group by user_id")
both("rel_collect_sorted", "select user_id, array_join(array_sort(collect_list(cast(event_id as string))), ',') as ids from {events} group by user_id", "select user_id, array_to_string(list_sort(list(event_id::varchar)), ',') as ids from events group by user_id")
both("rel_window_rank", "select o_orderkey, row_number() over w as rn, rank() over w as rk, dense_rank() over w as dr, ntile(4) over w as q, round(percent_rank() over w, 6) as pr, round(cume_dist() over w, 6) as cd from {orders} window w as (partition by o_orderpriority order by o_orderkey)")
both("rel_window_analytic", "select event_id, lag(event_id) over w as prev, lead(event_id) over w as next, first_value(event_id) over w as first, nth_value(event_id, 2) over w as second from {events} window w as (partition by user_id order by ts, event_id)")
both("rel_window_frames", "select event_id, round(avg(value) over (partition by user_id order by ts, event_id rows between 5 preceding and 5 following), 6) as near, count(*) over (partition by user_id order by ts, event_id rows unbounded preceding) as running from {events}")
both("rel_sort_nulls", "select doc_id, toxic from (select d.doc_id, l.toxic from {documents} d left join {labels} l on d.doc_id = l.doc_id) order by toxic nulls last, doc_id limit 300")
both("rel_limit_offset", "select o_orderkey from {orders} order by o_orderkey limit 20 offset 10")
both("rel_topk_per_group", "select * from (select o_orderpriority, o_orderkey, row_number() over (partition by o_orderpriority order by o_totalprice desc, o_orderkey) as r from {orders}) where r <= 5")
both("rel_union_distinct", "select doc_id from {documents} union select doc_id from {labels}")
both("rel_intersect", "select doc_id from {documents} intersect select doc_id from {labels}")
both("rel_intersect_all", "select lang from {documents} where doc_id < 50 intersect all select lang from {documents} where doc_id < 20")
both("rel_except", "select doc_id from {documents} except select doc_id from {labels}")
both("rel_except_all", "select lang from {documents} where doc_id < 50 except all select lang from {documents} where doc_id < 20")
both("rel_subquery_scalar", "select count(*) as n from {orders} where o_totalprice > (select avg(o_totalprice) from {orders})")
both("rel_subquery_in", "select c_custkey from {customer} where c_custkey in (select o_custkey from {orders} where o_totalprice > 200000)")
both("rel_subquery_correlated", "select c_custkey, (select count(*) from {orders} o where o.o_custkey = c.c_custkey) as n from {customer} c")
both("rel_subquery_exists", "select c_custkey from {customer} c where exists (select 1 from {orders} o where o.o_custkey = c.c_custkey and o.o_totalprice > 250000)")
both("rel_cte", "with big as (select o_custkey, count(*) as n from {orders} group by 1) select n, count(*) as customers from big group by n")
both("rel_cte_recursive", "with recursive top(hi) as (select cast(max(l_quantity) as int) from {lineitem}), t(n) as (select 1 union all select n + 1 from t, top where n < hi), q as (select cast(l_quantity as int) as n, count(*) as k from {lineitem} group by 1) select t.n, coalesce(k, 0) as n_lines from t left join q on t.n = q.n")
both("rel_join_asof", "select event_id, last_error from (select event_id, event_type, last_value(case when event_type = 'error' then event_id end, true) over (partition by user_id order by ts, event_id rows between unbounded preceding and 1 preceding) as last_error from {events}) where event_type = 'purchase'", "select event_id, last_error from (select event_id, event_type, last_value(case when event_type = 'error' then event_id end ignore nulls) over (partition by user_id order by ts, event_id rows between unbounded preceding and 1 preceding) as last_error from events) where event_type = 'purchase'")
both("rel_join_interval", "select a.event_id, count(*) as n from {events} a join {events} b on a.user_id = b.user_id and b.event_id between a.event_id - 500 and a.event_id group by a.event_id")
both("fn_string", "select doc_id, upper(lang) as u, trim(concat(' ', source, ' ')) as t, substring(source, 1, 3) as s, reverse(lang) as r, lpad(lang, 5, '*') as p, instr(source, 'c') as i, length(text) as n, replace(source, 'src', 'S') as x from {documents}")
both("fn_regex", "select doc_id, regexp_extract(source, '([0-9]+)', 1) as num, regexp_replace(source, '[a-z]+', '#') as r from {documents}")
both("fn_date", "select event_id, cast(year(ts) as bigint) as y, cast(month(ts) as bigint) as m, cast(day(ts) as bigint) as d, cast(hour(ts) as bigint) as h from {events}")
both("fn_interval", "select count(*) as n from {events} where ts + interval 1 day < timestamp_ntz '2024-01-20 00:00:00'", "select count(*) as n from events where ts + interval 1 day < timestamp '2024-01-20 00:00:00'")
both("fn_math", "select l_orderkey, l_linenumber, round(ln(l_extendedprice), 6) as a, round(sqrt(l_quantity), 6) as b, round(power(l_discount + 1, 3), 6) as c, greatest(l_quantity, 10) as d, least(l_tax, 0.05) as e from {lineitem}")
both("fn_array", "select vec_id, round(array_max(embedding), 4) as hi, round(array_min(embedding), 4) as lo, size(embedding) as n from {embeddings}", "select vec_id, round(list_max(embedding), 4) as hi, round(list_min(embedding), 4) as lo, len(embedding) as n from embeddings")
both("fn_map", "select doc_id, element_at(map('en', 1, 'fr', 2), lang) as code from {documents}", "select doc_id, map {'en': 1, 'fr': 2}[lang] as code from documents")
both("fn_struct", "select doc_id, s.a, s.b from (select doc_id, named_struct('a', lang, 'b', n_chars) as s from {documents})", "select doc_id, s.a, s.b from (select doc_id, {'a': lang, 'b': n_chars} as s from documents)")
both("fn_json", "select event_id, get_json_object(props, '$.k') as k from {events}", "select event_id, json_extract_string(props, '$.k') as k from events")
both("fn_cond", "select doc_id, coalesce(nullif(lang, 'en'), 'english') as l, if(n_chars > 1000, 1, 0) as big from {documents}")
both("fn_hash", "select doc_id, md5(text) as m, sha2(text, 256) as s from {documents}", "select doc_id, md5(text) as m, sha256(text) as s from documents")
both("fn_decimal", "select l_returnflag, cast(sum(cast(l_extendedprice as decimal(18,4))) as double) as total from {lineitem} group by 1")


def own(name: str, sql: str | None = None):
    def add(f):
        Q[name] = f
        if sql:
            SQL[name] = sql
        return f

    return add


@own("rel_csv_json_orc_roundtrip", "select n_nationkey, n_name, k from nation, (values ('csv'), ('json'), ('orc')) t(k)")
def _round_trip(s, d):
    base, parts = shared_dir(s, "formats"), []
    t = table(s, d, "nation").select("n_nationkey", "n_name")
    for k in ("csv", "json", "orc"):
        t.write.format(k).save(f"{base}/{k}")
        parts.append(s.read.format(k).schema(t.schema).load(f"{base}/{k}").withColumn("k", F.lit(k)))
    return parts[0].union(parts[1]).union(parts[2])


@own("rel_partitioned_write_read", "select doc_id, source from documents where lang = 'de'")
def _partitioned(s, d):
    path = shared_dir(s, "by-lang")
    t = table(s, d, "documents").select("doc_id", "source", "lang")
    t.write.partitionBy("lang").parquet(path)
    return s.read.schema(t.schema).parquet(path).where("lang = 'de'").select("doc_id", "source")


@own("rel_join_salted", "select l_orderkey, l_linenumber, p_brand from lineitem join part on l_partkey = p_partkey")
def _salted(s, d, salts: int = 8):
    l = table(s, d, "lineitem").withColumn("salt", F.pmod(F.xxhash64("l_orderkey", "l_linenumber"), F.lit(salts)))
    p = table(s, d, "part").select("p_partkey", "p_brand", F.explode(F.sequence(F.lit(0), F.lit(salts - 1))).alias("ps"))
    # The size that the optimizer gives an exploded table is that before the explode: left to itself it broadcasts all copies.
    return l.join(p.hint("merge"), (l.l_partkey == p.p_partkey) & (F.col("salt") == F.col("ps"))).select("l_orderkey", "l_linenumber", "p_brand")


@own("rel_union_by_name", "select doc_id, lang, null::integer as toxic from documents union all select doc_id, null, toxic from labels")
def _by_name(s, d):
    return table(s, d, "documents").select("doc_id", "lang").unionByName(table(s, d, "labels").select("doc_id", "toxic"), allowMissingColumns=True)


@own("rel_hll_distinct")
def _hll(s, d):
    from offlang.text.tokenize import words

    t = table(s, d, "documents").select(F.explode(words(F.col("text"))).alias("w"))
    return t.agg(F.hll_sketch_estimate(F.hll_sketch_agg("w", 14)).alias("sketch"), F.count_distinct("w").alias("exact"))


@own("udf_scalar_arrow", "select doc_id, length(text)::bigint as n from documents")
def _scalar(s, d):
    f = F.pandas_udf(lambda t: t.str.len(), "long")
    return table(s, d, "documents").select("doc_id", f("text").alias("n"))


@own("map_in_pandas", "select doc_id, n_chars * 2 as twice from documents")
def _map(s, d):
    return table(s, d, "documents").select("doc_id", "n_chars").mapInPandas(lambda it: (x.assign(twice=x.n_chars * 2)[["doc_id", "twice"]] for x in it), "doc_id long, twice long")


@own("rel_topk_sketch")
def _topk_sketch(s, d):
    """The most frequent words by a sketch of bounded size, beside their exact counts."""
    from offlang.text.tokenize import words

    t = table(s, d, "documents").select(F.explode(words(F.col("text"))).alias("w"))
    found = t.agg(F.expr("approx_top_k(w, 20, 20000)").alias("x")).select(F.inline("x")).toDF("w", "sketch")
    exact = t.join(found.select("w"), "w", "left_semi").groupBy("w").agg(F.count("*").alias("exact"))
    return found.join(exact, "w")


BIGRAMS = "with t as (select doc_id, regexp_extract_all(lower(text), '[\\p{L}\\p{N}]+') as t from documents), g as (select doc_id, unnest(list_transform(range(1, len(t)), lambda i: t[i] || ' ' || t[i + 1])) as gram from t) select doc_id, gram, count(*) as n from g group by 1, 2"


@own("udtf_ngrams", BIGRAMS)
def _udtf(s, d):
    """A table function that gives a row for each pair of neighbouring words."""
    from offlang.text.tokenize import words

    class Pairs:
        def eval(self, doc_id: int, tokens: list):
            for a, b in zip(tokens or [], (tokens or [])[1:], strict=False):
                yield doc_id, f"{a} {b}"

    s.udtf.register("offlang_bigrams", F.udtf(Pairs, returnType="id long, gram string"))
    t = table(s, d, "documents").select("doc_id", words(F.col("text")).alias("t"))
    return s.sql("select id as doc_id, gram, count(*) as n from {t}, lateral offlang_bigrams(doc_id, t) group by 1, 2", t=t)


@own("apply_in_pandas", "select quality, count(*) as n, round(avg(toxic), 6) as rate from labels group by 1")
def _apply(s, d):
    """A class at a time: for groups that are known to be small."""
    import pandas as pd

    one = lambda key, x: pd.DataFrame({"quality": [key[0]], "n": [len(x)], "rate": [round(float(x.toxic.mean()), 6)]})
    return table(s, d, "labels").groupBy("quality").applyInPandas(one, "quality int, n long, rate double")


@own("cogroup_pandas", "select lang, count(*) as n, count(l.doc_id) as n_labelled from documents d left join labels l on d.doc_id = l.doc_id group by 1")
def _cogroup(s, d):
    import pandas as pd

    docs = table(s, d, "documents").select("doc_id", "lang")
    marked = table(s, d, "labels").select("doc_id").join(table(s, d, "documents").select("doc_id", F.col("lang").alias("spoken")), "doc_id")
    one = lambda key, a, b: pd.DataFrame({"lang": [key[0]], "n": [len(a)], "n_labelled": [len(b)]})
    return docs.groupBy("lang").cogroup(marked.groupBy("spoken")).applyInPandas(one, "lang string, n long, n_labelled long")


@own("sql_surface", f"with {fx.LABELLED}, {fx.PAIRS}, s as ({fx.sessions_sql(1800).replace('cut as', 'with cut as', 1)} select count(distinct session_id) as n from placed) select (select n from s) as n_sessions, (select count(*) from pairs) as n_pairs, (select sum(len({fx.sql_words('text')}))::bigint from documents) as n_words, (select count(*) from documents where {fx.sql_chance(0.3, 'demo', 'doc_id')}) as n_drawn")
def _surface(s, d):
    """The registered views and functions, from SQL alone."""
    from offlang import sql

    sql.register(s, d)
    return s.sql("""select (select count(distinct session_id) from offlang_sessions_30m) as n_sessions, (select count(*) from offlang_chat_pairs) as n_pairs,
        (select sum(size(offlang_words(text))) from offlang_documents) as n_words, (select count_if(offlang_draw('demo', cast(doc_id as string)) < cast(0.3 * 4294967296 as bigint)) from offlang_documents) as n_drawn""")


@own("udaf_macro_f1", "with c as (select quality, count(*) filter (toxic = 1 and quality = 1) as t1, count(*) filter (toxic = 0 and quality = 0) as t0, count(*) filter (toxic = 1) + count(*) filter (quality = 1) as n1, count(*) filter (toxic = 0) + count(*) filter (quality = 0) as n0 from labels group by 1) select quality, round((coalesce(2 * t1 / nullif(n1, 0), 0) + coalesce(2 * t0 / nullif(n0, 0), 0)) / 2, 6) as f1 from c")
def _udaf(s, d):
    import pandas as pd

    def macro(y, p):
        f = []
        for c in (0, 1):
            tp, n = ((y == c) & (p == c)).sum(), (y == c).sum() + (p == c).sum()
            f.append(2 * tp / n if n else 0.0)
        return float(sum(f) / 2)

    macro.__annotations__ = {"y": pd.Series, "p": pd.Series, "return": float}
    f = F.pandas_udf(macro, "double")
    return table(s, d, "labels").groupBy("quality").agg(F.round(f("toxic", "quality"), 6).alias("f1"))
