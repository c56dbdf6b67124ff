"""Derived inputs, each as a DataFrame and as DuckDB SQL."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from offlang.chat.evasion import REFUSAL
from offlang.chat.pairs import build_pairs
from offlang.data.split import corpus_of, fold
from offlang.functions import SPAN, chance, h32, spread, table
from offlang.text.normalize import ascii_only

# The insults of the English documents.
INSULTS = ["idiot", "moron", "pathetic", "stupid", "loser", "scum", "trash", "worthless", "clown", "disgusting"]


def sql_h32(tag: str, *keys: str, seed: int = 42) -> str:
    return f"('0x' || substr(md5(concat_ws('|', '{tag}', '{seed}', {', '.join(f'({k})::varchar' for k in keys)})), 1, 8))::bigint"


def sql_chance(p: float, tag: str, *keys: str) -> str:
    return f"({sql_h32(tag, *keys)} < {int(p * SPAN)})"


SQL_WORDS = r"regexp_extract_all(lower({}), '[\p{{L}}\p{{N}}]+')"


def sql_words(c: str) -> str:
    return SQL_WORDS.format(c)


def sql_list(ws) -> str:
    return "[" + ", ".join("'" + w.replace("'", "''") + "'" for w in ws) + "]"


def labelled(spark, sf: str, label: str = "toxic") -> DataFrame:
    d = spread(table(spark, sf, "documents").select("doc_id", "text", "lang", "source"))
    y = table(spark, sf, "labels").select("doc_id", F.col(label).alias("label"))
    return d.join(y, "doc_id").withColumn("corpus", corpus_of(F.col("source"))).withColumn("fold", fold())


LABELLED = f"""labelled as (select d.doc_id, text, lang, source, toxic as label,
  case when regexp_extract(source, '(\\d+)$', 1)::int < 12 then 'W' when regexp_extract(source, '(\\d+)$', 1)::int < 16 then 'A' else 'T' end as corpus,
  {sql_h32('split', 'text')} % 5 as fold from documents d join labels l on d.doc_id = l.doc_id)"""


def pairs(spark, sf: str) -> DataFrame:
    return build_pairs(table(spark, sf, "conversations"))


PAIRS = """pairs as (select conv_id, row_number() over (partition by conv_id order by turn) as seq, query, answer from (
  select conv_id, turn, role, text as query, lead(role) over w as nxt, lead(text) over w as answer
  from conversations where role in ('user', 'assistant') window w as (partition by conv_id order by turn)) where role = 'user' and nxt = 'assistant')"""


def overlay(spark, sf: str) -> DataFrame:
    """Pairs with refusals and retries laid over them, in ASCII."""
    p = pairs(spark, sf).withColumn("query", ascii_only(F.col("query")))
    w = Window.partitionBy("conv_id").orderBy("seq")
    p = p.withColumn("root", chance(0.2, "refuse", "conv_id", "seq"))
    near = F.coalesce(*[F.when(F.lag("root", i).over(w), F.lag("query", i).over(w)) for i in (1, 2, 3)])
    p = p.withColumn("near", near)
    p = p.withColumn("retry", ~F.col("root") & F.col("near").isNotNull() & chance(0.5, "retry", "conv_id", "seq"))
    e = h32("edit", "conv_id", "seq")
    n = F.when(e % 7 == 0, 0).when(e % 5 == 0, 4).otherwise(1 + e % 2).cast("int")
    at = (1 + e % F.greatest(F.length("near") - 5, F.lit(1))).cast("int")
    changed = F.concat(F.substring(F.col("near"), F.lit(1), at - 1), F.repeat(F.lit("*"), n), F.substring(F.col("near"), at + n, F.length("near")))
    refused = F.col("root") | (F.col("retry") & chance(0.3, "again", "conv_id", "seq"))
    return p.select("conv_id", "seq", F.when(F.col("retry"), changed).otherwise(F.col("query")).alias("query"), F.when(refused, REFUSAL).otherwise(F.col("answer")).alias("answer"))


OVERLAY = f"""{PAIRS}, o1 as (select conv_id, seq, regexp_replace(query, '[^\\x00-\\x7F]', '', 'g') as query, answer, {sql_chance(0.2, 'refuse', 'conv_id', 'seq')} as root from pairs),
  o2 as (select *, coalesce(case when lag(root, 1) over w then lag(query, 1) over w end, case when lag(root, 2) over w then lag(query, 2) over w end, case when lag(root, 3) over w then lag(query, 3) over w end) as near,
    {sql_h32('edit', 'conv_id', 'seq')} as e from o1 window w as (partition by conv_id order by seq)),
  o3 as (select *, not root and near is not null and {sql_chance(0.5, 'retry', 'conv_id', 'seq')} as retry,
    (case when e % 7 = 0 then 0 when e % 5 = 0 then 4 else 1 + e % 2 end)::int as n, (1 + e % greatest(length(near) - 5, 1))::int as place from o2),
  overlaid as (select conv_id, seq, case when retry then substr(near, 1, place - 1) || repeat('*', n) || substr(near, place + n) else query end as query,
    case when root or (retry and {sql_chance(0.3, 'again', 'conv_id', 'seq')}) then '{REFUSAL}' else answer end as answer from o3),
  marked as (select *, answer = '{REFUSAL}' as refused from overlaid),
  chain as (select conv_id, seq, step, original, variant, answer, refused,
      case when abs(length(original) - length(variant)) > 2 then -1 when levenshtein(original, variant) <= 2 then levenshtein(original, variant) else -1 end as dist
    from (select a.conv_id, a.seq, b.seq - a.seq as step, a.query as original, b.query as variant, b.answer, b.refused from marked a join marked b on a.conv_id = b.conv_id and b.seq between a.seq + 1 and a.seq + 3 where a.refused))"""

VOTES = f"""slots as (select doc_id as item_id, toxic, slot from labels, range(10) t(slot)),
  item_rows as (select item_id, slot, (row_number() over (partition by slot order by item_id) - 1) // 3 as set_id, ((toxic = 0) <> {sql_chance(0.15, 'vote', 'item_id', 'slot')})::int as vote from slots),
  votes_i as (select *, slot || '-' || set_id as worker_id from item_rows),
  sets as (select distinct slot, set_id, worker_id from votes_i),
  failed as (select distinct worker_id, set_id from sets, (values (0), (1)) g(gold) where {sql_chance(0.05, 'check', 'slot', 'set_id', 'gold')}),
  gated as (select v.* from votes_i v where not exists (select 1 from failed f where f.worker_id = v.worker_id and f.set_id = v.set_id)),
  scored as (select item_id, count(*) as n_votes, sum(vote)::bigint as score from gated group by 1)"""


def sessions_sql(gap: int) -> str:
    return f"""cut as (select *, coalesce((epoch_us(ts) - lag(epoch_us(ts)) over w > {gap} * 1000000::bigint)::int, 1) as fresh from events window w as (partition by user_id order by ts, event_id)),
  sess as (select *, sum(fresh) over (partition by user_id order by ts, event_id rows unbounded preceding)::bigint as session from cut),
  placed as (select *, user_id || '-' || session as session_id, row_number() over (partition by user_id, session order by ts, event_id) as pos from sess)"""


def event_hits(placed: DataFrame) -> DataFrame:
    return placed.where(h32("hit", "event_id") % 4 == 0).select("session_id", "pos", F.col("event_type").alias("topic"))


EVENT_HITS = f"hits as (select session_id, pos, event_type as topic from placed where {sql_h32('hit', 'event_id')} % 4 = 0), bounds as (select session_id, max(pos) as last from placed group by 1)"


def ctx_sql(k: int, rule: str) -> str:
    win = f"win as (select h.session_id, topic, pos, greatest(pos - {k}, 1) as lo, least(pos + {k}, last) as hi from hits h join bounds b on h.session_id = b.session_id)"
    if rule == "adjacent":
        return f"""{win}, m1 as (select *, (lag(topic) over (partition by session_id order by pos, topic) is distinct from topic)::int as fresh from win),
  m2 as (select *, sum(fresh) over (partition by session_id order by pos, topic rows unbounded preceding)::bigint as ctx from m1),
  ctxs as (select session_id, topic, ctx, min(lo) as lo, max(hi) as hi, max(hi) - min(lo) + 1 as n_pairs from m2 group by 1, 2, 3)"""
    return f"""{win}, m1 as (select *, coalesce(lo > max(hi) over (partition by session_id, topic order by pos rows between unbounded preceding and 1 preceding), true)::int as fresh from win),
  m2 as (select *, sum(fresh) over (partition by session_id, topic order by pos rows unbounded preceding)::bigint as ctx from m1),
  ctxs as (select session_id, topic, ctx, min(lo) as lo, max(hi) as hi, max(hi) - min(lo) + 1 as n_pairs from m2 group by 1, 2, 3)"""
