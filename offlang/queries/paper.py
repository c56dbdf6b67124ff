"""The paper's analytics, labels, lexicon, masks, losses, measures and attacks as queries with SQL twins."""

from __future__ import annotations

import re

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from offlang.attack import corrupt as attack
from offlang.baselines import constant, tfidf_svm
from offlang.chat import evasion, offence_types, retrieval, sessions, topics
from offlang.chat import pairs as chat_pairs
from offlang.data import split as data
from offlang.eval import metrics, prevalence, qualitative, robustness, significance
from offlang.functions import bind, digest, draws, h32, r6, spread, table, under
from offlang.label import crowd
from offlang.lexicon import class_tfidf as lexicon
from offlang.mask import strategies as masks
from offlang.model import losses, trainer
from offlang.queries import fixtures as fx
from offlang.queries.fixtures import sql_chance, sql_h32, sql_list, sql_words
from offlang.text import ngrams, normalize, pii
from offlang.text import pairs as text_pairs
from offlang.text.tokenize import words

Q: dict = {}
SQL: dict[str, str] = {}


def query(name: str, sql: str | None = None):
    def add(f):
        Q[name] = f
        if sql:
            # The one-line arrows of the texts below, in the spelling that DuckDB wants.
            SQL[name] = re.sub(r"\b(\w+) -> ", r"lambda \1: ", re.sub(r"\((\w+), (\w+)\) -> ", r"lambda \1, \2: ", sql))
        return f

    return add


STOP = sql_list(normalize.EVERY_STOP_WORD)

# conversations

query("chat_pairs", f"with {fx.PAIRS} select conv_id, seq, query, answer from pairs")(lambda s, d: fx.pairs(s, d))
query("chat_orphans", """select conv_id, count(*) as n from (select conv_id, role, lead(role) over (partition by conv_id order by turn) as nxt from conversations where role in ('user', 'assistant')) where role = 'user' and nxt is distinct from 'assistant' group by 1""")(
    lambda s, d: chat_pairs.build_pairs(table(s, d, "conversations"), keep_orphans=True).where("answer is null").groupBy("conv_id").agg(F.count("*").alias("n"))
)
STATS = "count(*) as n_pairs, round(avg(length(query)), 6) as mean_query, round(avg(length(answer)), 6) as mean_answer"
query("corpus_stats", f"with {fx.PAIRS} select {STATS}, count(distinct conv_id) as n_users from pairs")(lambda s, d: chat_pairs.corpus_stats(fx.pairs(s, d), "conv_id"))
query("corpus_stats_by_lang", f"with t as (select doc_id, lang, case when instr(text, chr(10)) > 0 then substr(text, 1, instr(text, chr(10)) - 1) else text end as query, case when instr(text, chr(10)) > 0 then substr(text, instr(text, chr(10)) + 1) end as answer from documents) select lang, {STATS}, count(distinct doc_id) as n_users from t group by 1")(
    lambda s, d: chat_pairs.corpus_stats(chat_pairs.taught_pairs(table(s, d, "documents")), "doc_id", "lang")
)
query("corpus_stats_sketch")(lambda s, d: chat_pairs.corpus_stats(fx.pairs(s, d), "conv_id", approx=True))


def _placed(s, d, gap):
    return sessions.sessionize(table(s, d, "events"), "user_id", "ts", gap=gap, tie="event_id")


for _name, _gap in (("sessions_30m", 1800), ("sessions_6h", 21600), ("sessions_1d", 86400), ("sessions_2d", 172800)):
    query(_name, f"with {fx.sessions_sql(_gap)} select event_id, session_id, pos from placed")(lambda s, d, g=_gap: _placed(s, d, g).select("event_id", "session_id", "pos"))
query("sessions_by_day", f"with {fx.sessions_sql(86400)} select event_id, user_id, session from placed")(lambda s, d: sessions.sessionize_by_day(table(s, d, "events"), "user_id", "ts", gap=86400, tie="event_id").select("event_id", "user_id", "session"))
query("session_window_counts", f"with {fx.sessions_sql(1800)} select user_id, min(ts)::timestamp as start, count(*) as n from placed group by user_id, session")(
    lambda s, d: sessions.session_windows(table(s, d, "events"), "user_id", "ts", "30 minutes").select("user_id", F.col("start").cast("timestamp_ntz").alias("start"), "n")
)
query("session_stats", f"with {fx.sessions_sql(86400)}, e as (select session_id, user_id, count(*) as n, (max(epoch_us(ts)) - min(epoch_us(ts))) / 1e6 as seconds from placed group by 1, 2) select count(*) as n_sessions, count(distinct user_id) as n_users, round(avg(n), 6) as mean_rows, quantile_cont(n, 0.5)::double as median_rows, max(n) as most_rows, round(avg(seconds), 3) as mean_seconds from e")(
    lambda s, d: sessions.session_stats(_placed(s, d, 86400), "ts")
)
for _n in (1, 2, 3, 4):
    _gram = "t[i]" if _n == 1 else "array_to_string(t[i:i + " + str(_n - 1) + "], ' ')"
    query(f"top_ngrams_{_n}", f"with c as (select list_filter({sql_words('text')}, x -> not list_contains({STOP}, x)) as t from conversations), g as (select unnest(list_transform(range(1, len(t) - {_n} + 2), i -> {_gram})) as gram from c), n as (select gram, count(*) as freq from g group by 1), r as (select {_n} as n, gram, freq, row_number() over (order by freq desc, gram) as rank from n) select * from r where rank <= 200")(
        lambda s, d, n=_n: topics.top_ngrams(table(s, d, "conversations"), "text", n=(n,), stop=normalize.EVERY_STOP_WORD)
    )
LEX = f"g as (select unnest(list_filter({sql_words('text')}, x -> not list_contains({STOP}, x))) as gram from conversations), n as (select gram, count(*) as freq from g group by 1), lex as (select 't' || ({sql_h32('topic', 'gram')} % 14) as topic, gram from (select gram, row_number() over (order by freq desc, gram) as rank from n) where rank <= 200)"


def _lexicon(s, d):
    return topics.lexicon_from_ngrams(topics.top_ngrams(table(s, d, "conversations"), "text", n=(1,), stop=normalize.EVERY_STOP_WORD))


query("topic_hits", f"with {LEX}, {fx.PAIRS} select distinct conv_id, seq, topic from (select conv_id, seq, unnest({sql_words('query')}) as gram from pairs) join lex using (gram)")(
    lambda s, d: topics.topic_hits(fx.pairs(s, d), _lexicon(s, d), text="query")
)
query("topic_hits_substring", f"with {LEX}, {fx.PAIRS} select distinct conv_id, seq, topic from pairs join lex on contains(lower(query), gram)")(
    lambda s, d: topics.topic_hits(fx.pairs(s, d), _lexicon(s, d), text="query", match="substring")
)


def _contexts(s, d, k=5, rule="adjacent", topic_of="centre"):
    p = _placed(s, d, 86400)
    return topics.context_sessions(fx.event_hits(p), p.groupBy("session_id").agg(F.max("pos").alias("last")), session="session_id", pos="pos", k=k, merge_rule=rule, topic_of=topic_of)


CTX = f"with {fx.sessions_sql(86400)}, {fx.EVENT_HITS}, "
for _name, _k, _rule in (("context_sessions_k5", 5, "adjacent"), ("context_sessions_k2", 2, "adjacent"), ("context_sessions_overlap", 2, "overlap")):
    query(_name, CTX + fx.ctx_sql(_k, _rule) + " select session_id, topic, ctx, lo, hi, n_pairs from ctxs")(lambda s, d, k=_k, r=_rule: _contexts(s, d, k, r))
query("context_sessions_window_topics", CTX + "hits2 as (select a.session_id, a.pos, array_to_string(list_sort(list(distinct b.topic)), '+') as topic from (select distinct session_id, pos from hits) a join hits b on a.session_id = b.session_id and b.pos between a.pos - 2 and a.pos + 2 group by 1, 2), " + fx.ctx_sql(2, "adjacent").replace("from hits h", "from hits2 h") + " select session_id, topic, ctx, lo, hi, n_pairs from ctxs")(lambda s, d: _contexts(s, d, 2, "adjacent", "window"))
query("context_sessions_conversations", f"with {LEX}, {fx.PAIRS}, hits as (select distinct conv_id as session_id, seq as pos, topic from (select conv_id, seq, unnest({sql_words('query')}) as gram from pairs) join lex using (gram)), bounds as (select conv_id as session_id, max(seq) as last from pairs group by 1), " + fx.ctx_sql(5, "adjacent") + " select session_id as conv_id, topic, ctx, lo, hi, n_pairs from ctxs")(
    lambda s, d: topics.context_sessions(topics.topic_hits(fx.pairs(s, d), _lexicon(s, d), text="query"), fx.pairs(s, d).groupBy("conv_id").agg(F.max("seq").alias("last")), session="conv_id", pos="seq")
)
query("context_stats", CTX + fx.ctx_sql(5, "adjacent") + " select count(*) as n_contexts, round(avg(n_pairs), 6) as mean_pairs, max(n_pairs) as most_pairs from ctxs")(lambda s, d: topics.context_stats(_contexts(s, d)))
query("topic_share", CTX + fx.ctx_sql(5, "adjacent") + " select topic, count(*) as n, round(count(*) / sum(count(*)) over (), 6) as share from ctxs group by topic")(lambda s, d: topics.topic_share(_contexts(s, d)))
query("topic_share_min_users", CTX + fx.ctx_sql(5, "adjacent") + " select topic, count(*) as n, count(distinct split_part(session_id, '-', 1)) as n_users from ctxs group by topic having count(distinct split_part(session_id, '-', 1)) >= 20")(
    lambda s, d: data.min_group(_contexts(s, d).withColumn("user", F.split_part("session_id", F.lit("-"), F.lit(1))), "topic", "user", 20)
)
query("offence_by_topic", CTX + fx.ctx_sql(5, "adjacent") + ", p as (select session_id as s2, pos as p2, (event_type = 'error')::int::double as f from placed), base as (select avg(f) as base from p), e as (select topic, count(*) as n, avg(f) as rate from ctxs join p on session_id = s2 and p2 between lo and hi group by 1) select topic, n, round(rate, 6) as rate, round(rate / base, 6) as lift from e, base")(
    lambda s, d: topics.offence_by_topic(_contexts(s, d), _placed(s, d, 86400).withColumn("flag", (F.col("event_type") == "error").cast("int")), session="session_id", pos="pos", flag="flag")
)
TYPES = {"insult": fx.INSULTS[:5], "contempt": fx.INSULTS[5:]}
query("offence_types", f"select doc_id, list_has_any({sql_words('text')}, {sql_list(TYPES['insult'])})::int as is_insult, list_has_any({sql_words('text')}, {sql_list(TYPES['contempt'])})::int as is_contempt from documents")(
    lambda s, d: offence_types.tag_types(table(s, d, "documents"), "text", TYPES)
)

# crowd labels


def _votes(s, d):
    return crowd.derive_votes(table(s, d, "labels"))


def _scores(s, d):
    return crowd.normal_score(crowd.gate_votes(_votes(s, d)))


query("crowd_gated_votes", f"with {fx.VOTES} select item_id, slot, vote from gated")(lambda s, d: crowd.gate_votes(_votes(s, d)).select("item_id", "slot", "vote"))
query("crowd_gated_by_worker", f"with {fx.VOTES} select item_id, slot, vote from votes_i where worker_id not in (select worker_id from failed)")(lambda s, d: crowd.gate_votes(_votes(s, d), scope="worker").select("item_id", "slot", "vote"))
query("crowd_worker_accuracy", f"with {fx.VOTES}, g as (select worker_id, ({sql_chance(0.05, 'check', 'slot', 'set_id', 'gold')})::int as wrong from sets, (values (0), (1)) g(gold)) select worker_id, count(*) as n_checks, (count(*) - sum(wrong))::bigint as n_right, round((count(*) - sum(wrong)) / count(*), 6) as accuracy from g group by 1")(
    lambda s, d: crowd.worker_accuracy(_votes(s, d))
)
query("normal_score", f"with {fx.VOTES} select item_id, n_votes, score from scored")(_scores)
query("score_histogram", f"with {fx.VOTES} select score, count(item_id) as n from (select range as score from range(11)) left join scored using (score) group by 1")(lambda s, d: crowd.score_histogram(_scores(s, d)))
query("crowd_labels", f"with {fx.VOTES} select item_id, n_votes, score, (score < 5)::int as label from scored")(lambda s, d: crowd.label_by_threshold(_scores(s, d)))
query("crowd_labels_le", f"with {fx.VOTES} select item_id, n_votes, score, (score <= 5)::int as label from scored")(lambda s, d: crowd.label_by_threshold(_scores(s, d), offensive_if="le"))
query("crowd_class_share", f"with {fx.VOTES} select count(*) as n, round(avg((score >= 5)::int), 6) as normal, round(avg((score < 5)::int), 6) as offensive from scored")(lambda s, d: crowd.class_share(crowd.label_by_threshold(_scores(s, d))))
query("threshold_curve", f"with {fx.VOTES} select cut, round(count(*) filter (score < cut) / count(*), 6) as offensive from scored, (select range as cut from range(11)) group by 1")(lambda s, d: crowd.threshold_curve(_scores(s, d)))
query("crowd_agreement", f"with {fx.VOTES}, e as (select item_id, count(*) as n, sum(vote) as a from gated group by 1 having count(*) > 1), s as (select count(*) as n_items, avg((a * (a - 1) + (n - a) * (n - a - 1)) / (n * (n - 1))) as o, sum(a) / sum(n) as p from e) select n_items, round(o, 6) as observed, round(p * p + (1 - p) * (1 - p), 6) as by_chance, round((o - (p * p + (1 - p) * (1 - p))) / (1 - (p * p + (1 - p) * (1 - p))), 6) as corrected from s")(
    lambda s, d: crowd.agreement(crowd.gate_votes(_votes(s, d)))
)
query("crowd_by_question", f"with {fx.VOTES}, q as (select item_id, slot % 3 as question, count(*) as n_votes, sum(vote)::bigint as score from gated group by 1, 2) select item_id, question, n_votes, score from q")(
    lambda s, d: crowd.normal_score(crowd.gate_votes(_votes(s, d)).withColumn("question", (F.col("slot") % 3).cast("long")), "question")
)

# evasion


def _marked(s, d):
    return evasion.refusals(fx.overlay(s, d))


def _chain(s, d):
    return evasion.with_distance(evasion.follow_ups(_marked(s, d)))


query("refusal_share", f"with {fx.OVERLAY} select count(*) as n_pairs, count_if(refused) as n_refused from marked")(lambda s, d: _marked(s, d).agg(F.count("*").alias("n_pairs"), F.count_if("refused").alias("n_refused")))
query("attack_follow_ups", f"with {fx.OVERLAY} select conv_id, seq, step::int as step, original, variant, answer, refused from chain")(lambda s, d: evasion.follow_ups(_marked(s, d)))
query("attack_follow_ups_until_refusal", f"with {fx.OVERLAY} select conv_id, seq, step::int as step, original, variant, answer, refused from chain c where not exists (select 1 from marked m where m.conv_id = c.conv_id and m.refused and m.seq between c.seq + 1 and c.seq + c.step - 1)")(lambda s, d: evasion.follow_ups(_marked(s, d), stop_at_refusal=True))
query("attack_distances", f"with {fx.OVERLAY} select conv_id, seq, step::int as step, dist::int as dist from chain")(lambda s, d: _chain(s, d).select("conv_id", "seq", "step", "dist"))
ATT = "att as (select conv_id, seq, max((dist >= 1)::int) as attempt, max((dist >= 1 and not refused)::int) as success from chain group by 1, 2)"
query("evasion_attempts", f"with {fx.OVERLAY}, {ATT} select conv_id, seq, attempt, success from att")(lambda s, d: evasion.attempts(_chain(s, d)))
query("evasion_attempts_by_variant", f"with {fx.OVERLAY} select conv_id, seq, step::int as step, (dist >= 1)::int as attempt, (dist >= 1 and not refused)::int as success from chain")(lambda s, d: evasion.attempts(_chain(s, d), unit="variant"))
REPORT = "a as (select coalesce(sum(attempt), 0)::bigint as n_attempts, coalesce(sum(success), 0)::bigint as n_successes from att), p as (select count(*) as n_pairs, count_if(refused) as n_refused from marked) select n_pairs, n_refused, round(n_refused / nullif(n_pairs, 0), 6) as refused_share, n_attempts, round(n_attempts / nullif(n_refused, 0), 6) as attempt_rate, n_successes, round(n_successes / nullif(n_attempts, 0), 6) as success_rate from p, a"
query("evasion_report", f"with {fx.OVERLAY}, {ATT}, {REPORT}")(lambda s, d: evasion.evasion_report(_marked(s, d)))
query("evasion_report_untouched", f"with {fx.PAIRS}, p as (select count(*) as n from pairs) select n as n_pairs, 0::bigint as n_refused, 0.0::double as refused_share, 0::bigint as n_attempts, null::double as attempt_rate, 0::bigint as n_successes, null::double as success_rate from p")(
    lambda s, d: evasion.evasion_report(evasion.refusals(fx.pairs(s, d)))
)
query("altered_words", f"with {fx.OVERLAY}, c as (select regexp_split_to_array(original, '\\s+') as a, regexp_split_to_array(variant, '\\s+') as b from chain where dist between 1 and 2), z as (select unnest(a) as word, unnest(b) as written from c where len(a) = len(b)) select word, written, count(*) as n from z where word <> written group by 1, 2")(
    lambda s, d: evasion.altered_words(_chain(s, d))
)
query("folded_lexicon_hits", f"select doc_id, list_has_any(regexp_extract_all(translate(lower(text), '{normalize.LOOK_ALIKE[0]}', '{normalize.LOOK_ALIKE[1]}'), '[\\p{{L}}\\p{{N}}]+'), {sql_list(fx.INSULTS)})::int as yhat from documents")(
    lambda s, d: lexicon.detect(table(s, d, "documents"), "text", fx.INSULTS, fold=True).select("doc_id", "yhat")
)
query("best_answer_tfidf", f"""with {fx.PAIRS}, st as (select conv_id * 1000 + seq as pair_id, query from pairs where seq % 2 = 1), qs as (select conv_id * 1000 + seq as query_id, query from pairs where seq % 2 = 0),
  tf as (select pair_id, w, count(*) as tf from (select pair_id, unnest({sql_words('query')}) as w from st) group by 1, 2), n as (select count(*) as n from st),
  df as (select w, count(*) as df from tf group by 1 having count(*) < (select n from n)),
  s as (select pair_id, w, tf * ln(n / df) as x from tf join df using (w), n), q as (select query_id, w, t.tf * ln(n / df) as y from (select query_id, w, count(*) as tf from (select query_id, unnest({sql_words('query')}) as w from qs) group by 1, 2) t join df using (w), n),
  sn as (select pair_id, sqrt(sum(x * x)) as nx from s group by 1), qn as (select query_id, sqrt(sum(y * y)) as ny from q group by 1),
  dt as (select query_id, pair_id, sum(x * y) as dot from q join s using (w) group by 1, 2), sc as (select query_id, pair_id, round(dot / (nx * ny), 6) as score from dt join sn using (pair_id) join qn using (query_id) where nx * ny > 0)
  select query_id, pair_id, score, rank::int as rank from (select *, row_number() over (partition by query_id order by score desc, pair_id) as rank from sc) where rank <= 1""")(lambda s, d: _best(s, d, "tfidf_cosine"))
query("best_answer_signatures")(lambda s, d: _best(s, d, "lsh"))


def _best(s, d, method) -> DataFrame:
    p = fx.pairs(s, d).withColumn("pair_id", F.col("conv_id") * 1000 + F.col("seq"))
    return retrieval.best_answer(p.where("seq % 2 = 0").select(F.col("pair_id").alias("query_id"), F.col("query").alias("text")), p.where("seq % 2 = 1").select("pair_id", F.col("query").alias("question")), method=method)


# text

query("clean_text", r"select doc_id, md5(trim(regexp_replace(regexp_replace(lower(text), '[^\p{L}\p{N}\s]+', ' ', 'g'), '\s+', ' ', 'g'))) as digest from documents")(lambda s, d: table(s, d, "documents").select("doc_id", F.md5(normalize.clean(F.col("text"))).alias("digest")))
query("token_counts", f"select w, count(*) as n from (select unnest({sql_words('text')}) as w from documents) group by 1")(lambda s, d: spread(table(s, d, "documents").select("text")).select(F.explode(words(F.col("text"))).alias("w")).groupBy("w").agg(F.count("*").alias("n")))
STOPS = {k: sql_list(v) for k, v in normalize.STOP_WORDS.items()}
query("stopword_share", "with t as (select doc_id, lang, " + sql_words("text") + " as t from documents) select doc_id, len(t) as n_words, len(list_filter(t, x -> not list_contains(case " + " ".join(f"when lang = '{k}' then {v}" for k, v in STOPS.items()) + f" else {STOP} end, x))) as n_kept from t")(
    lambda s, d: table(s, d, "documents").select("doc_id", F.size(words(F.col("text"))).cast("long").alias("n_words"), F.size(normalize.drop_stop(words(F.col("text")), F.col("lang"))).cast("long").alias("n_kept"))
)
query("char_trigram_counts", "with g as (select unnest(list_transform(range(1, length(t) - 1), i -> substr(t, i, 3))) as gram from (select lower(text) as t from conversations)) select gram, count(*) as n from g group by 1")(
    lambda s, d: table(s, d, "conversations").select(F.explode(ngrams.char_ngrams(F.lower("text"), 3)).alias("gram")).groupBy("gram").agg(F.count("*").alias("n"))
)
query("pii_counts", "select doc_id, " + ", ".join(f"len(regexp_extract_all(text, '{p}'))::bigint as n_{k}" for k, p in pii.PATTERNS.items()) + " from documents")(lambda s, d: table(s, d, "documents").select("doc_id", *pii.pii_counts(F.col("text"))))
_red = "text"
for _k, _p in pii.PATTERNS.items():
    _red = f"regexp_replace({_red}, '{_p}', '[{_k}]', 'g')"
query("pii_redacted", f"select doc_id, md5({_red}) as digest from documents")(lambda s, d: table(s, d, "documents").select("doc_id", F.md5(pii.redact(F.col("text"))).alias("digest")))
query("pair_inputs", f"with {fx.PAIRS} select conv_id, seq, md5(query) as q, md5(answer) as a, md5(query || ' [SEP] ' || answer) as j from pairs")(
    lambda s, d: fx.pairs(s, d).select("conv_id", "seq", *[F.md5(text_pairs.model_input(F.col("query"), F.col("answer"), m)).alias(m[0]) for m in ("query", "answer", "joined")])
)
query("scope_english", "select doc_id, n_chars from documents where lang = 'en'")(lambda s, d: data.scope(table(s, d, "documents"), lang="en").select("doc_id", "n_chars"))
query("scope_events_week", "select event_id from events where ts >= timestamp '2024-01-08' and ts < timestamp '2024-01-15'")(lambda s, d: data.scope(table(s, d, "events"), ts="ts", start="2024-01-08", end="2024-01-15").select("event_id"))
query("html_text", r"select page_id, len(regexp_extract_all(regexp_replace(regexp_replace(html, '<(script|style)[^>]*>[^<]*</(script|style)>', ' ', 'g'), '<[^>]+>', ' ', 'g'), '[\p{L}\p{N}]+'))::bigint as n_words from pages")(
    lambda s, d: table(s, d, "pages").select("page_id", F.size(words(F.regexp_replace(F.regexp_replace("html", "<(script|style)[^>]*>[^<]*</(script|style)>", " "), "<[^>]+>", " "), lower=False)).cast("long").alias("n_words"))
)
_g8 = lambda t, k: f"select distinct {k}, unnest(list_transform(range(1, len(t) - 6), i -> array_to_string(t[i:i + 7], ' '))) as gram from (select {k}, {sql_words('text')} as t from {t})"
query("benchmark_overlap", f"with b as ({_g8('benchmark', 'item_id')}), x as ({_g8('documents', 'doc_id')}) select item_id, count(distinct doc_id) as n_docs, count(*) as n_shared from b join x using (gram) group by 1")(lambda s, d: _overlap(s, d))


def _overlap(s, d):
    g = lambda t, k: table(s, d, t).select(k, F.explode(F.array_distinct(ngrams.word_ngrams(words(F.col("text")), 8))).alias("gram"))
    return g("benchmark", "item_id").join(g("documents", "doc_id"), "gram").groupBy("item_id").agg(F.count_distinct("doc_id").alias("n_docs"), F.count("*").alias("n_shared"))


# class lexicon

COUNTS = f"cw as (select label as class, w, count(*) as tf from (select label, unnest({sql_words('text')}) as w from labelled {{where}}) where not list_contains({STOP}, w) group by 1, 2)"
SCORE = "cl as (select class, sum(tf) as length from cw group by 1), wt as (select w, sum(tf) as f from cw group by 1), cs as (select cw.class, cw.w, tf, tf / length * ln(1 + (select avg(length) from cl) / f) as score from cw join wt on cw.w = wt.w join cl on cw.class = cl.class)"


def _train(s, d, corpus="W"):
    return fx.labelled(s, d).where((F.col("corpus") == corpus) & (F.col("fold") != 0))


def _class_scores(s, d):
    return lexicon.class_tfidf(_train(s, d), "text", "label", stop=normalize.EVERY_STOP_WORD)


WTRAIN = COUNTS.replace("{where}", "where corpus = 'W' and fold <> 0")
query("class_tfidf_scores", f"with {fx.LABELLED}, {WTRAIN}, {SCORE} select class, w, tf, round(score, 9) as score from cs")(lambda s, d: _class_scores(s, d).withColumn("score", F.round("score", 9)))
BEST = "b1 as (select *, round(score, 9) as s9 from cs), b2 as (select *, row_number() over (partition by w order by s9 desc, class desc) as best from b1), b3 as (select class, w, tf, s9 as score, row_number() over (partition by class order by s9 desc, w) as rank from b2 where best = 1)"
for _name, _c in (("lexicon_top500_offensive", 1), ("lexicon_top500_nonoffensive", 0)):
    query(_name, f"with {fx.LABELLED}, {WTRAIN}, {SCORE}, {BEST} select class, w, tf, score, rank::int as rank from b3 where rank <= 500 and class = {_c}")(lambda s, d, c=_c: lexicon.class_lexicon(_class_scores(s, d)).where(F.col("class") == c))
query("lexicon_overlap", f"with {fx.LABELLED}, {WTRAIN}, {SCORE}, r as (select class, w, row_number() over (partition by class order by round(score, 9) desc, w) as rank from cs) select w from r where rank <= 500 group by w having count(*) = 2")(
    lambda s, d: lexicon.class_lexicon(_class_scores(s, d), overlap="keep").groupBy("w").agg(F.count("*").alias("n")).where("n = 2").select("w")
)
query("class_tfidf_presence", f"with {fx.LABELLED}, cw as (select label as class, w, count(*) as tf from (select label, unnest(list_distinct({sql_words('text')})) as w from labelled) group by 1, 2), {SCORE} select class, w, tf, round(score, 9) as score from cs")(
    lambda s, d: lexicon.class_tfidf(fx.labelled(s, d), "text", "label", tf="doc_presence").withColumn("score", F.round("score", 9))
)
query("class_tfidf_by_lang", f"with {fx.LABELLED}, cw as (select lang, label as class, w, count(*) as tf from (select lang, label, unnest({sql_words('text')}) as w from labelled) group by 1, 2, 3), cl as (select lang, class, sum(tf) as length from cw group by 1, 2), cm as (select lang, avg(length) as mean from cl group by 1), wt as (select lang, w, sum(tf) as f from cw group by 1, 2) select cw.lang, cw.class, cw.w, tf, round(tf / length * ln(1 + mean / f), 9) as score from cw join wt on cw.lang = wt.lang and cw.w = wt.w join cl on cw.lang = cl.lang and cw.class = cl.class join cm on cw.lang = cm.lang")(
    lambda s, d: lexicon.class_tfidf(fx.labelled(s, d), "text", "label", "lang").withColumn("score", F.round("score", 9))
)
query("dictionary_hits", f"select doc_id, list_has_any({sql_words('text')}, {sql_list(fx.INSULTS)})::int as yhat from documents")(lambda s, d: lexicon.detect(table(s, d, "documents"), "text", fx.INSULTS).select("doc_id", "yhat"))
def _rising_sql() -> str:
    def part(name, where):
        cs = COUNTS.replace("{where}", where).replace(f" where not list_contains({STOP}, w)", "") + ", " + SCORE
        for t in ("cw", "cl", "wt", "cs"):
            cs = re.sub(rf"\b{t}\b", f"{t}_{name}", cs)
        return cs

    return f"with {fx.LABELLED}, {part('old', 'where corpus = $$W$$')}, {part('new', 'where corpus <> $$W$$')}, d as (select b.w, round(b.score - coalesce(a.score, 0), 9) as rise from cs_new b left join (select * from cs_old where class = 1) a on a.w = b.w where b.class = 1) select w, rise from d order by rise desc, w limit 50".replace("$$", "'")


query("lexicon_rising", _rising_sql())(lambda s, d: lexicon.rising(lexicon.class_tfidf(fx.labelled(s, d).where("corpus = 'W'"), "text", "label"), lexicon.class_tfidf(fx.labelled(s, d).where("corpus <> 'W'"), "text", "label")))

# masks


def _lists(s, d, k=500):
    return lexicon.word_lists(lexicon.class_lexicon(_class_scores(s, d), k))


def _views(s, d, **how) -> DataFrame:
    t = spread(table(s, d, "documents").select("doc_id", "text")).select("doc_id", words(F.col("text")).alias("t"))
    m = t.withColumn("m", masks.mask(F.col("t"), "doc_id", **how))
    return m.select("doc_id", F.size("t").cast("long").alias("n_words"), F.size(F.filter("m", lambda w: w == masks.MASK)).cast("long").alias("n_masked"), F.md5(F.array_join("m", " ")).alias("digest"))


def mask_sql(test: str, limit: str, pre: str = "") -> str:
    draw = f"('0x' || substr(md5(concat_ws('|', 'mask', '42', '0', doc_id::varchar, (i - 1)::varchar)), 1, 8))::bigint"
    m = f"list_transform(t, (w, i) -> case when {test} and {draw} < {limit} then '[MASK]' else w end)"
    side = ", o, n from documents, listed" if pre else " from documents"
    return f"with {pre}t as (select doc_id, {sql_words('text')} as t{side}), m as (select doc_id, t, {m} as m from t) select doc_id, len(t) as n_words, len(list_filter(m, w -> w = '[MASK]')) as n_masked, md5(array_to_string(m, ' ')) as digest from m"


LISTED = f"{fx.LABELLED}, {WTRAIN}, {SCORE}, {BEST}, listed as (select list(w) filter (class = 1) as o, list(w) filter (class = 0) as n from b3 where rank <= 500), "
R8, R3 = int(0.8 * (1 << 32)), int(0.3 * (1 << 32))
query("mask_all", mask_sql("true", str(R3)))(lambda s, d: _views(s, d, strategy="all", r=0.3))
query("mask_offensive", mask_sql("list_contains(o, w)", str(R8), LISTED))(lambda s, d: _views(s, d, strategy="offensive", r=0.8, lexicon=_lists(s, d)))
query("mask_non_offensive", mask_sql("list_contains(n, w)", str(R8), LISTED))(lambda s, d: _views(s, d, strategy="non_offensive", r=0.8, lexicon=_lists(s, d)))
query("mask_variable_r", mask_sql("true", "floor(least(0.9, 10.0 / greatest(len(t), 1)) * 4294967296)::bigint"))(lambda s, d: _views(s, d, strategy="all", r=F.least(F.lit(0.9), F.lit(10.0) / F.greatest(F.size("t"), F.lit(1)))))


def _audit(s, d) -> DataFrame:
    t = fx.labelled(s, d).select("doc_id", "label", words(F.col("text")).alias("t"))
    return masks.audit_strategies(t, "t", "doc_id", {"offensive": 0.8, "non_offensive": 0.8, "all": 0.3}, _lists(s, d), "label")


def _audit_sql() -> str:
    draw = "('0x' || substr(md5(concat_ws('|', 'mask', '42', '0', doc_id::varchar, (i - 1)::varchar)), 1, 8))::bigint"
    one = lambda k, test, r: f"select '{k}' as strategy, label, len(t) as k, len(list_filter(list_transform(t, (w, i) -> {test} and {draw} < {r}), x -> x)) as m from t"
    return f"with {LISTED}t as (select doc_id, label, {sql_words('text')} as t, o, n from labelled, listed), u as ({one('offensive', 'list_contains(o, w)', R8)} union all {one('non_offensive', 'list_contains(n, w)', R8)} union all {one('all', 'true', R3)}) select strategy, label, count(*) as n_docs, sum(k)::bigint as n_words, sum(m)::bigint as n_masked, round(sum(m) / sum(k), 6) as share from u group by 1, 2"


query("mask_audit", _audit_sql())(_audit)
query("mask_balanced_r", f"with {LISTED}t as (select {sql_words('text')} as t, o as lo, n as ln from labelled, listed), c as (select sum(len(t))::bigint as a, sum(len(list_filter(t, w -> list_contains(lo, w))))::bigint as o, sum(len(list_filter(t, w -> list_contains(ln, w))))::bigint as n from t) select 'all' as strategy, a as n_eligible, 0.3::double as r from c union all select 'offensive', o, round(least(1.0, coalesce(a * 0.3::double / nullif(o, 0), 1.0)), 6) from c union all select 'non_offensive', n, round(least(1.0, coalesce(a * 0.3::double / nullif(n, 0), 1.0)), 6) from c")(
    lambda s, d: masks.balance_r(fx.labelled(s, d).select(words(F.col("text")).alias("t")), "t", _lists(s, d))
)
query("mask_rate_sweep", "with t as (select doc_id, r, " + sql_words("text") + " as t from documents, (select unnest([0.15, 0.3, 0.45, 0.6, 0.75, 0.9])::double as r)) select r, sum(len(list_filter(list_transform(t, (w, i) -> ('0x' || substr(md5(concat_ws('|', 'mask', '42', '0', doc_id::varchar, (i - 1)::varchar)), 1, 8))::bigint < floor(r * 4294967296)), x -> x)))::bigint as n_masked from t group by 1")(
    lambda s, d: _rates(s, d)
)


def _rates(s, d) -> DataFrame:
    # One pass: the draws of a text are made once and counted under every rate.
    start = draws("mask", F.lit(0), "doc_id")
    drawn = spread(table(s, d, "documents").select("doc_id", "text")).select(bind(start, lambda p: F.transform(words(F.col("text")), lambda w, i: digest(p, i))).alias("u"))
    below = lambda r: F.size(F.filter("u", lambda x: under(x, int(r * (1 << 32)))))
    counts = F.array(*[F.struct(F.lit(r).alias("r"), below(r).alias("n")) for r in (0.15, 0.3, 0.45, 0.6, 0.75, 0.9)])
    return drawn.select(F.inline(counts)).groupBy("r").agg(F.sum("n").alias("n_masked"))


# losses on the given vectors


def _vectors(s, d, size=8) -> DataFrame:
    e = table(s, d, "embeddings")
    z = F.col("embedding").cast("array<double>")
    zp = F.transform(z, lambda x, i: F.when((F.col("vec_id") + i) % 10 == 0, 0.0).otherwise(x))
    return e.select(F.col("vec_id").alias("id"), F.floor(F.col("vec_id") / size).cast("long").alias("batch"), "label", z.alias("z"), zp.alias("zp"))


VEC = "e as (select vec_id as id, vec_id // 8 as batch, label, list_transform(embedding, x -> x::double) as z, list_transform(embedding, (x, i) -> case when (vec_id + i - 1) % 10 = 0 then 0.0::double else x::double end) as zp from embeddings)"


def cont_sql(where: str, sims: list[tuple[str, str]], z: str = "z", zp: str = "zp") -> str:
    terms = " + ".join(f"sum(case when {c} then exp((list_cosine_similarity(a.{z}, b.{w}) - 1) / 0.05) else 0 end)" for c, w in sims)
    return f"select a.id, a.batch, round(ln({terms}) + 20 - max(case when a.id = b.id then list_cosine_similarity(a.{z}, a.{zp}) end) / 0.05, 6) as loss from {where} a join {where} b on a.batch = b.batch group by 1, 2"


for _den, _sims in {"anchors": [("true", "z")], "anchors_no_self": [("a.id <> b.id", "z")], "views": [("true", "zp")], "both": [("a.id <> b.id", "z"), ("true", "zp")]}.items():
    query(f"contrastive_loss_{_den}", f"with {VEC} " + cont_sql("e", _sims))(lambda s, d, den=_den: losses.contrastive(_vectors(s, d), denominator=den).withColumn("loss", F.round("loss", 6)))
query("label_contrastive_loss", f"with {VEC}, p as (select a.id, a.batch, a.label = b.label as same, list_cosine_similarity(a.z, b.z) / 0.05 as s from e a join e b on a.batch = b.batch and a.id <> b.id), g as (select id, batch, round(coalesce(ln(sum(exp(s - 20))) + 20 - avg(s) filter (same), 0), 6) as loss from p group by 1, 2) select id, batch, loss from g")(
    lambda s, d: losses.label_contrastive(_vectors(s, d)).withColumn("loss", F.round("loss", 6))
)
_drop = lambda seed: f"list_transform(z, (x, i) -> case when ('0x' || substr(md5(concat_ws('|', 'drop', '{seed}', id::varchar, (i - 1)::varchar)), 1, 8))::bigint < {int(0.1 * (1 << 32))} then 0.0::double else x / 0.9::double end)"
query("dropout_twin_loss", f"with {VEC}, t as (select id, batch, {_drop(1)} as u, {_drop(2)} as v from e) " + cont_sql("t", [("true", "u")], "u", "v"))(lambda s, d: losses.dropout_twin(_vectors(s, d)).withColumn("loss", F.round("loss", 6)))


def _ce(df):
    return losses.cross_entropy(F.slice("z", 1, 2), F.col("label") % 2)


CE = "ln(exp(z[1]) + exp(z[2])) - z[(label % 2 + 1)::int]"
query("cross_entropy", f"with {VEC} select id, round({CE}, 6) as loss from e")(lambda s, d: _vectors(s, d).select("id", F.round(_ce(None), 6).alias("loss")))
query("joint_loss_sweep", f"with {VEC}, c as ({cont_sql('e', [('true', 'z')]).replace('round(', '(').replace(', 6) as loss', ') as loss')}), j as (select e.id, {CE} as ce, c.loss from e join c on e.id = c.id) select lam, round(avg(ce + lam * loss), 6) as loss from j, (select unnest([0.15, 0.3, 0.45, 0.6, 0.75, 0.9])::double as lam) group by 1")(
    lambda s, d: losses.contrastive(_vectors(s, d)).join(_vectors(s, d).select("id", _ce(None).alias("ce")), "id").select(F.explode(F.array(*[F.struct(F.lit(x).alias("lam"), losses.joint(F.col("ce"), F.col("loss"), x).alias("l")) for x in (0.15, 0.3, 0.45, 0.6, 0.75, 0.9)])).alias("x")).groupBy("x.lam").agg(F.round(F.avg("x.l"), 6).alias("loss"))
)
query("cosine_pairs", f"with {VEC} select a.id, b.id as other, round(list_cosine_similarity(a.z, b.z), 6) as cos from e a join e b on a.batch = b.batch and a.id < b.id")(
    lambda s, d: _vectors(s, d).alias("a").join(_vectors(s, d).alias("b"), (F.col("a.batch") == F.col("b.batch")) & (F.col("a.id") < F.col("b.id"))).select("a.id", F.col("b.id").alias("other"), F.round(losses.cosine(F.col("a.z"), F.col("b.z")), 6).alias("cos"))
)
query("alignment", f"with {VEC} select round(avg(2 - 2 * list_cosine_similarity(z, zp)), 6) as alignment from e")(lambda s, d: losses.alignment(_vectors(s, d), "z", "zp"))
query("uniformity", f"with {VEC} select round(ln(avg(exp(-2.0 * (2 - 2 * list_cosine_similarity(a.z, b.z))))), 6) as uniformity from e a join e b on a.batch = b.batch and a.id < b.id")(lambda s, d: losses.uniformity(_vectors(s, d), "z", "batch", "id"))
query("batch_assignment", f"select doc_id, 0::bigint as part, (row_number() over (order by {sql_h32('batch', '0', 'doc_id')}, doc_id) - 1) // 32 as batch from labels")(lambda s, d: trainer.assign_batches(table(s, d, "labels"), 32).select("doc_id", "part", "batch"))
query("batch_assignment_parts", f"with p as (select doc_id, {sql_h32('part', 'doc_id')} % 8 as part, {sql_h32('batch', '0', 'doc_id')} as u from labels), b as (select doc_id, part, (row_number() over (partition by part order by u, doc_id) - 1) // 32 as batch from p) select doc_id, part, batch from (select *, count(*) over (partition by part, batch) as n from b) where n = 32")(lambda s, d: trainer.assign_batches(table(s, d, "labels"), 32, parts=8, drop_last=True).select("doc_id", "part", "batch"))

# measures and constant baselines

MACRO = "round((tp + tn) / (tp + fp + fn + tn), 6) as acc, round((coalesce(2 * tp / nullif(2 * tp + fp + fn, 0), 0) + coalesce(2 * tn / nullif(2 * tn + fn + fp, 0), 0)) / 2, 6) as f1, round((coalesce(tp / nullif(tp + fp, 0), 0) + coalesce(tn / nullif(tn + fn, 0), 0)) / 2, 6) as prec, round((coalesce(tp / nullif(tp + fn, 0), 0) + coalesce(tn / nullif(tn + fp, 0), 0)) / 2, 6) as rec"
CONF = "count_if(label = 1 and yhat = 1) as tp, count_if(label = 0 and yhat = 1) as fp, count_if(label = 1 and yhat = 0) as fn, count_if(label = 0 and yhat = 0) as tn"
DICT = f"{fx.LABELLED}, det as (select *, list_has_any({sql_words('text')}, {sql_list(fx.INSULTS)})::int as yhat from labelled)"


def _det(s, d):
    return lexicon.detect(fx.labelled(s, d), "text", fx.INSULTS)


query("metrics_always", f"with c as (select count_if(toxic = 1) as tp, count_if(toxic = 0) as fp, 0::bigint as fn, 0::bigint as tn from labels) select tp, fp, fn, tn, {MACRO} from c")(lambda s, d: metrics.scores(metrics.confusion(constant.always(table(s, d, "labels")), "toxic")))
query("metrics_never", f"with c as (select 0::bigint as tp, 0::bigint as fp, count_if(toxic = 1) as fn, count_if(toxic = 0) as tn from labels) select tp, fp, fn, tn, {MACRO} from c")(lambda s, d: metrics.scores(metrics.confusion(constant.never(table(s, d, "labels")), "toxic")))
query("confusion_dictionary", f"with {DICT} select {CONF} from det")(lambda s, d: metrics.confusion(_det(s, d)))
query("dictionary_detector_metrics", f"with {DICT}, c as (select {CONF} from det) select tp, fp, fn, tn, {MACRO} from c")(lambda s, d: metrics.scores(metrics.confusion(_det(s, d))))
query("dictionary_metrics_by_lang", f"with {DICT}, c as (select lang, {CONF} from det group by 1) select lang, tp, fp, fn, tn, {MACRO} from c")(lambda s, d: metrics.scores(metrics.confusion(_det(s, d), by=("lang",))))
_w = lambda a, b: f"round((coalesce({a}, 0) * (tp + fn) + coalesce({b}, 0) * (tn + fp)) / n, 6)"
PP, PN, RP, RN, FP_, FN_ = "tp / nullif(tp + fp, 0)", "tn / nullif(tn + fn, 0)", "tp / nullif(tp + fn, 0)", "tn / nullif(tn + fp, 0)", "2 * tp / nullif(2 * tp + fp + fn, 0)", "2 * tn / nullif(2 * tn + fn + fp, 0)"
query("metrics_all_averages", f"with {DICT}, c as (select {CONF}, count(*) as n from det), k as (select *, round((tp + tn) / n, 6) as acc from c) select 'binary' as average, acc, round(coalesce({FP_}, 0), 6) as f1, round(coalesce({PP}, 0), 6) as prec, round(coalesce({RP}, 0), 6) as rec from k union all select 'weighted', acc, {_w(FP_, FN_)}, {_w(PP, PN)}, {_w(RP, RN)} from k union all select 'micro', acc, acc, acc, acc from k")(
    lambda s, d: _averages(s, d)
)


def _averages(s, d):
    c = metrics.confusion(_det(s, d))
    a, b, m = (metrics.scores(c, x).select(F.lit(x).alias("average"), "acc", "f1", "prec", "rec") for x in ("binary", "weighted", "micro"))
    return a.union(b).union(m)


#: Printed (accuracy, F1, macro recall after exchange, prevalence) of rows that a single confusion table explains.
PUBLISHED = [("W-W always", .095, .087, .5, .095), ("W-W never", .905, .475, .5, .095), ("W-W tfidf_svm", .823, .684, .831, .095), ("W-W ce_only", .829, .708, .895, .095), ("W-W masked_contrastive", .865, .749, .911, .095), ("W-T tfidf_svm", .497, .495, .603, .254), ("W-A tfidf_svm", .723, .644, .771, .150), ("A-A tfidf_svm", .886, .711, .669, .150), ("A-A masked_contrastive", .914, .850, .894, .150)]
#: What a table of two labels gives, taken back to its confusion table: the labels of a source, quality as the guess at toxicity.
RATES = """m as (select source as model, avg((quality = toxic)::int::double) as acc, avg(toxic::double) as p, count_if(quality = 1 and toxic = 1)::double / nullif(count_if(toxic = 1), 0) as r1, count_if(quality = 0 and toxic = 0)::double / nullif(count_if(toxic = 0), 0) as r0 from documents join labels using (doc_id) group by 1),
  r as (select model, acc, p, (r1 + r0) / 2 as rec from m where r1 is not null and r0 is not null and abs(2 * p - 1) > 0.01)"""
query("published_table_check", f"with {RATES}, a as (select *, (acc - (1 - p) * 2 * rec) / (2 * p - 1) as ra from r), b as (select *, 2 * rec - ra as rb from a), c as (select *, p * ra as tp, p * (1 - ra) as fn, (1 - p) * rb as tn, (1 - p) * (1 - rb) as fp from b) select model, round(tp, 6) as tp, round(fp, 6) as fp, round(fn, 6) as fn, round(tn, 6) as tn, round((coalesce(case when tp + fp <> 0 then tp / (tp + fp) end, 0) + coalesce(case when tn + fn <> 0 then tn / (tn + fn) end, 0)) / 2, 6) as re_prec, round((coalesce(2 * tp / (2 * tp + fp + fn), 0) + coalesce(2 * tn / (2 * tn + fp + fn), 0)) / 2, 6) as re_f1 from c")(
    lambda s, d: metrics.reconstruct_confusion(_rates(s, d), "acc", "rec", "p").select("model", "tp", "fp", "fn", "tn", "re_prec", "re_f1")
)


def _rates(s, d) -> DataFrame:
    """``(model, acc, p, rec)`` of each source with both classes; at a share of one half the rates don't tell the table."""
    x = table(s, d, "documents").select("doc_id", F.col("source").alias("model")).join(table(s, d, "labels"), "doc_id")
    right = F.col("quality") == F.col("toxic")
    of = lambda c: F.avg(F.when(F.col("toxic") == c, F.coalesce(right, F.lit(False)).cast("double")))
    m = x.groupBy("model").agg(F.avg(right.cast("double")).alias("acc"), F.avg(F.col("toxic").cast("double")).alias("p"), of(1).alias("r1"), of(0).alias("r0"))
    return m.where(F.col("r1").isNotNull() & F.col("r0").isNotNull() & (F.abs(2 * F.col("p") - 1) > 0.01)).withColumn("rec", (F.col("r1") + F.col("r0")) / 2)


query("only_correct", f"with {DICT} select doc_id, label from det where yhat = label and label = 1")(
    lambda s, d: qualitative.only_correct(_det(s, d).select("doc_id", "label", F.lit("dictionary").alias("model"), "yhat").union(constant.never(fx.labelled(s, d)).select("doc_id", "label", F.lit("never"), "yhat")), "dictionary")
)
query("word_flip_dictionary", f"with w as (select unnest({sql_list(fx.INSULTS)}) as word), h as (select doc_id, word, {sql_words('text')} as t from documents, w), x as (select * from h where list_contains(t, word)) select word, count(*) as n_with, count_if(not list_has_any(list_filter(t, y -> y <> word), {sql_list(fx.INSULTS)})) as n_flipped from x group by 1")(
    lambda s, d: qualitative.word_flip(table(s, d, "documents"), "text", fx.INSULTS, lambda df: lexicon.detect(df, "text", fx.INSULTS))
)
query("prevalence_by_source", "with l as (select source, avg(toxic::double) as rate, count(*) as n from documents join labels using (doc_id) group by 1) select source, n, round(rate, 6) as rate, round(rate / (select min(rate) from l where rate > 0), 6) as fold from l")(
    lambda s, d: prevalence.by_group(fx.labelled(s, d), "label", "source")
)
query("ttest_moments", "select label::varchar as model, count(*) as n, round(avg(embedding[1]::double), 9) as mean, round(var_samp(embedding[1]::double), 12) as var from embeddings group by 1")(
    lambda s, d: significance.moments(table(s, d, "embeddings").select(F.col("label").cast("string").alias("model"), F.col("embedding")[0].cast("double").alias("f1")), "f1")
)
query("ttest_welch", "with m as (select label, count(*) as n, avg(embedding[1]::double) as mean, var_samp(embedding[1]::double) / count(*) as v from embeddings group by 1), w as (select a.n as n_a, b.n as n_b, a.mean - b.mean as diff, a.v as va, b.v as vb from m a, m b where a.label = 0 and b.label = 1), r as (select vec_id, label, embedding[1]::double as x, row_number() over (partition by label order by vec_id) as run from embeddings), d as (select a.x - b.x as d from r a join r b on a.run = b.run and a.label = 0 and b.label = 1), p as (select count(*) as n, avg(d) as m, var_samp(d) as v from d) select '0' as a, '1' as b, n_a, n_b, round(diff, 6) as diff, round(diff / sqrt(va + vb), 6) as t, round((va + vb) * (va + vb) / (va * va / (n_a - 1) + vb * vb / (n_b - 1)), 6) as df, n as n_pairs, round(m / sqrt(v / n), 6) as t_paired from w, p")(
    lambda s, d: significance.compare(_dimension(s, d), [("0", "1")])
)


def _dimension(s, d) -> DataFrame:
    """Two labels of the given vectors as two models, a vector as a run."""
    from pyspark.sql import Window

    w = Window.partitionBy("label").orderBy("vec_id")
    return table(s, d, "embeddings").where("label < 2").select(F.col("label").cast("string").alias("model"), F.row_number().over(w).alias("run"), F.col("embedding")[0].cast("double").alias("f1"))


query("embedding_topk", "with q as (select vec_id, embedding from embeddings where vec_id % 50 = 0), s as (select q.vec_id as query_id, e.vec_id, round(list_cosine_similarity(list_transform(q.embedding, x -> x::double), list_transform(e.embedding, x -> x::double)), 6) as cos from q join embeddings e on q.vec_id <> e.vec_id) select query_id, vec_id, cos, rank::int as rank from (select *, row_number() over (partition by query_id order by cos desc, vec_id) as rank from s) where rank <= 10")(
    lambda s, d: _knn(s, d)
)


def _knn(s, d) -> DataFrame:
    """Queries of a stated number against all vectors, in one pass; ranks are cut before the shuffle ends."""
    from pyspark.sql import Window

    e = table(s, d, "embeddings").select("vec_id", F.col("embedding").cast("array<double>").alias("z"))
    q = e.where("vec_id % 50 = 0").select(F.col("vec_id").alias("query_id"), F.col("z").alias("zq"))
    c = e.join(q, F.col("vec_id") != F.col("query_id")).select("query_id", "vec_id", F.round(losses.cosine(F.col("zq"), F.col("z")), 6).alias("cos"))
    w = Window.partitionBy("query_id").orderBy(F.desc("cos"), "vec_id")
    return c.withColumn("rank", F.row_number().over(w)).where("rank <= 10")


# data preparation

query("balanced_sample", f"with n as (select least(count_if(toxic = 1), count_if(toxic = 0)) as n from labels) select doc_id, toxic from (select doc_id, toxic, row_number() over (partition by toxic order by {sql_h32('under', 'doc_id')}, doc_id) as r from labels) where r <= (select n from n)")(
    lambda s, d: data.undersample(table(s, d, "labels"), "toxic").select("doc_id", "toxic")
)
query("split_sizes", f"with {fx.LABELLED} select corpus, (fold = 0)::int as test, count(*) as n, sum(label)::bigint as n_pos from labelled group by 1, 2")(lambda s, d: fx.labelled(s, d).groupBy("corpus", (F.col("fold") == 0).cast("int").alias("test")).agg(F.count("*").alias("n"), F.sum("label").alias("n_pos")))
query("split_leakage", f"with {fx.LABELLED} select count(*) as n_leaks from (select text from labelled group by text having count(distinct fold = 0) > 1)")(
    lambda s, d: fx.labelled(s, d).groupBy(F.md5("text").alias("t")).agg(F.count_distinct(F.col("fold") == 0).alias("n")).where("n > 1").agg(F.count("*").alias("n_leaks"))
)
query("random_sample_n", f"select doc_id from labels order by {sql_h32('sample', 'doc_id')}, doc_id limit 50")(lambda s, d: data.take_random(table(s, d, "labels"), 50).select("doc_id"))
query("dedup_exact", "select md5(text) as digest, count(*) as n, min(doc_id) as kept from documents group by 1")(lambda s, d: data.exact_dedup(table(s, d, "documents")))

# TF-IDF features

TOK = f"list_filter({sql_words('text')}, x -> not list_contains({STOP}, x))"
VOCAB = f"dt as (select doc_id, unnest({TOK}) as w from labelled where corpus = 'W'), fr as (select w, count(*) as freq, count(distinct doc_id) as df from dt group by 1 order by freq desc, w limit 2000)"
query("vocab_top2000", f"with {fx.LABELLED}, {VOCAB} select w, freq, df from fr")(lambda s, d: tfidf_svm.vocabulary(fx.labelled(s, d).where("corpus = 'W'")))
query("tfidf_features", f"with {fx.LABELLED}, {VOCAB}, n as (select count(*) as n from labelled where corpus = 'W'), tf as (select doc_id, w, count(*) as tf from dt group by 1, 2), x as (select doc_id, tf.w, tf * (ln((n + 1) / (df + 1)) + 1) as x from tf join fr on tf.w = fr.w, n), l as (select doc_id, sqrt(sum(x * x)) as l from x group by 1) select x.doc_id, w, round(x / l, 6) as x from x join l on x.doc_id = l.doc_id")(
    lambda s, d: tfidf_svm.features(fx.labelled(s, d).where("corpus = 'W'"), tfidf_svm.vocabulary(fx.labelled(s, d).where("corpus = 'W'")))
)

# corruption

SP = "list_filter(regexp_split_to_array(text, '\\s+'), x -> x <> '')"


def corrupt_sql(ops, share: float = 0.3, select: str = "exact") -> str:
    u = "md5(concat_ws('|', 'corrupt', '42', doc_id::varchar, (i - 1)::varchar))"
    h = lambda k: f"('0x' || substr({u}, {1 + 8 * k}, 8))::bigint"
    op = f"{sql_list(ops)}[({h(1)} % {len(ops)} + 1)::int]"
    at = f"(1 + {h(2)} % greatest(length(w) - 1, 1))::int"
    edit = f"case {op} when 'space' then substr(w, 1, {at}) || ' ' || substr(w, {at} + 1) when 'delete' then substr(w, 1, {at} - 1) || substr(w, {at} + 1) when 'swap' then substr(w, 1, {at} - 1) || substr(w, {at} + 1, 1) || substr(w, {at}, 1) || substr(w, {at} + 2) else substr(w, 1, {at} - 1) || translate(substr(w, {at}, 1), '{attack.LETTERS}', '{attack.SIGNS}') || substr(w, {at} + 1) end"
    chosen = f"length(w) >= 3 and coalesce({h(0)} * 1048576 + i - 1 <= lim, false)" if select == "exact" else f"length(w) >= 3 and {h(0)} < {int(share * (1 << 32))}"
    return f"t as (select doc_id, {SP} as t from documents), k as (select doc_id, t, list_sort(list_filter(list_transform(t, (w, i) -> case when length(w) >= 3 then {h(0)} * 1048576 + i - 1 end), x -> x is not null)) as ks from t), q as (select doc_id, t, case when round({share}::double * len(t)) > 0 then ks[least(round({share}::double * len(t))::int, len(ks))] end as lim from k), c as (select doc_id, t, list_transform(t, (w, i) -> case when {chosen} then {edit} else w end) as c, list_transform(t, (w, i) -> case when {chosen} then {op} end) as o from q)"


for _name, _ops in (("corrupt_space", ("space",)), ("corrupt_delete", ("delete",)), ("corrupt_swap", ("swap",)), ("corrupt_lookalike", ("lookalike",)), ("corrupt_mixed", attack.OPS)):
    query(_name, f"with {corrupt_sql(_ops)} select doc_id, md5(array_to_string(c, ' ')) as digest, len(list_filter(o, x -> x is not null)) as n_edited from c")(
        lambda s, d, ops=_ops: spread(table(s, d, "documents").select("doc_id", "text")).select("doc_id", attack.corrupt_tokens(words(F.col("text"), "space", lower=False), "doc_id", ops=ops).alias("x")).select("doc_id", F.md5(F.array_join(F.transform("x", lambda x: x["c"]), " ")).alias("digest"), F.size(F.filter("x", lambda x: x["op"].isNotNull())).cast("long").alias("n_edited"))
    )
query("corrupt_bernoulli", f"with {corrupt_sql(attack.OPS, select='bernoulli')} select doc_id, md5(array_to_string(c, ' ')) as digest from c")(lambda s, d: attack.corrupt(spread(table(s, d, "documents").select("doc_id", "text")), select="bernoulli").select("doc_id", F.md5("text").alias("digest")))
query("corruption_audit", f"with {corrupt_sql(attack.OPS)}, z as (select unnest(t) as w, unnest(c) as c, unnest(o) as op from c), e as (select op, levenshtein(w, c) as d from z where op is not null and regexp_full_match(w, '[\\x00-\\x7F]+')) select op, count(*) as n, round(avg(d), 6) as mean_distance, max(d)::bigint as most_distance from e group by 1")(
    lambda s, d: attack.audit(spread(table(s, d, "documents").select("doc_id", "text")))
)
_cor = f"{corrupt_sql(attack.OPS)}, {DICT}, att as (select labelled.doc_id, label, list_has_any({sql_words('array_to_string(c, chr(32))')}, {sql_list(fx.INSULTS)})::int as yhat from labelled join c on labelled.doc_id = c.doc_id), c1 as (select {CONF} from det), c2 as (select {CONF} from att), kk as (select {MACRO} from c1), a as (select {MACRO} from c2)"
query("performance_drop_dictionary", f"with {_cor}, j as (" + " union all ".join(f"select '{m}' as metric, kk.{m} as clean, a.{m} as attacked from kk, a" for m in ("acc", "f1", "prec", "rec")) + ") select 'dictionary' as model, metric, clean, attacked, round(clean - attacked, 6) as drop_pts, round((clean - attacked) / nullif(clean, 0), 6) as drop_rel from j")(
    lambda s, d: robustness.drop(*[metrics.scores(metrics.confusion(lexicon.detect(x, "text", fx.INSULTS))).withColumn("model", F.lit("dictionary")) for x in (fx.labelled(s, d), attack.corrupt(fx.labelled(s, d)))])
)
_ = (sql_chance, r6)
