"""Word workloads: replacement in role words of conversations and in event words of user-days."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..functions import words as w
from ..lang.regex import automaton

QUERIES: dict = {}
ORACLES: dict[str, str] = {}
ROLES, EVENTS = "uas", "vcesp"

_ROLE = "SELECT conv_id, string_agg(substr(role, 1, 1), '' ORDER BY turn) AS w FROM conversations GROUP BY conv_id"
_DAY = "SELECT user_id, ts::DATE AS day, string_agg(substr(event_type, 1, 1), '' ORDER BY ts, event_id) AS w FROM events GROUP BY 1, 2"


def replaced(base: str, keys: str, views: dict[str, str], only_ends: bool = True) -> str:
    """Recursive replacement of one occurrence at a time; views are DuckDB regular expressions of whole words."""
    step = " UNION ".join(f"SELECT {keys}, substr(r.w, 1, i - 1) || '{s}' || substr(r.w, i + n) FROM r, range(1, 12) a(i), range(1, 12) b(n) WHERE i + n - 1 <= length(r.w) AND regexp_full_match(substr(r.w, i, n), '{p}')" for s, p in views.items())
    none = " AND ".join(f"NOT regexp_matches(w, '{p}')" for p in views.values())
    return f"WITH RECURSIVE base AS ({base}), r({keys}, w) AS (SELECT {keys}, w FROM base UNION ({step})) SELECT DISTINCT {keys}, w AS outcome FROM r" + (f" WHERE {none}" if only_ends else "")


def query(name, sql=None):
    def keep(f):
        QUERIES[name] = f
        if sql:
            ORACLES[name] = sql
        return f

    return keep


ROLE_VIEW = w.views_of(ROLES, {"+": "u.a.u"})
_ER1 = replaced(_ROLE, "conv_id", {"+": "uau"})


@query("er_single_conversation", _ER1)
def er_single_conversation(spark, sf_dir):
    return w.er_outcomes(w.role_words(spark, sf_dir), ROLE_VIEW)


@query("op_udtf_er", _ER1)
def op_udtf_er(spark, sf_dir):
    """The same through a table function in a lateral join."""
    spark.udtf.register("pathviews_outcomes", w.er_udtf(ROLE_VIEW))
    w.role_words(spark, sf_dir).createOrReplaceTempView("pathviews_role_words")
    return spark.sql("SELECT conv_id, outcome FROM pathviews_role_words, LATERAL pathviews_outcomes(w)")


_STEPS = f"""WITH RECURSIVE base AS ({_ROLE}), r(conv_id, w, k) AS (SELECT conv_id, w, 0 FROM base UNION SELECT conv_id, substr(r.w, 1, i - 1) || '+' || substr(r.w, i + 3), k + 1 FROM r, range(1, 12) a(i) WHERE substr(r.w, i, 3) = 'uau')
SELECT conv_id, greatest(1, max(k))::INTEGER AS k, count(DISTINCT w) FILTER (NOT contains(w, 'uau')) AS n_outcomes FROM r GROUP BY conv_id"""


@query("er_single_k", _STEPS)
def er_single_k(spark, sf_dir):
    return w.er_measures(w.role_words(spark, sf_dir), ROLE_VIEW)


@query("op_pandas_udf_count", f"SELECT conv_id, n_outcomes FROM ({_STEPS})")
def op_pandas_udf_count(spark, sf_dir):
    return er_single_k(spark, sf_dir).select("conv_id", "n_outcomes")


@query("er_some_replacement", replaced(_ROLE, "conv_id", {"+": "uau"}, only_ends=False))
def er_some_replacement(spark, sf_dir):
    return w.er_outcomes(w.role_words(spark, sf_dir), ROLE_VIEW, exhaustive=False)


@query("er_figure2", replaced(_DAY, "user_id, day", {"+": "v(cv)*|vcp"}))
def er_figure2(spark, sf_dir):
    return w.er_outcomes(w.day_words(spark, sf_dir), w.views_of(EVENTS, {"+": "v.(c.v)*|v.c.p"}))


MULTI = {"1": "v.c", "2": "c.p", "3": "e+"}


@query("er_multi_view", replaced(_DAY, "user_id, day", {"1": "vc", "2": "cp", "3": "e+"}))
def er_multi_view(spark, sf_dir):
    return w.er_outcomes(w.day_words(spark, sf_dir), w.views_of(EVENTS, MULTI))


@query("er_mask_only", f"SELECT * FROM ({_DAY}) WHERE NOT regexp_matches(w, 'vc|cp|e')")
def er_mask_only(spark, sf_dir):
    return w.day_words(spark, sf_dir).where(w.no_match(F.col("w"), w.views_of(EVENTS, MULTI), EVENTS))


@query("er_first", f"SELECT conv_id, w, replace(w, 'uau', '+') AS outcome FROM ({_ROLE})")
def er_first(spark, sf_dir):
    """One outcome of each word, from the left."""
    return w.er_first(w.role_words(spark, sf_dir), ROLE_VIEW)


@query("op_word_collect", f"SELECT user_id, day, w FROM ({_DAY})")
def op_word_collect(spark, sf_dir):
    return w.day_words(spark, sf_dir)


@query("op_listagg", _ROLE)
def op_listagg(spark, sf_dir):
    w.table(spark, sf_dir, "conversations").createOrReplaceTempView("pathviews_conversations")
    return spark.sql("SELECT conv_id, listagg(substr(role, 1, 1)) WITHIN GROUP (ORDER BY turn) AS w FROM pathviews_conversations GROUP BY conv_id")


@query("op_array_fold_dfa", f"SELECT user_id, day, w, regexp_full_match(w, '(vc)*') AS matched FROM ({_DAY})")
def op_array_fold_dfa(spark, sf_dir):
    return w.day_words(spark, sf_dir).withColumn("matched", w.path_matches(w.letters("w"), automaton("(v.c)*", EVENTS)))


@query("op_string_words", f"SELECT conv_id, translate(w, 'uas', 'RST') AS renamed, length(w)::BIGINT AS n, replace(w, 'uau', '+') AS shortened FROM ({_ROLE})")
def op_string_words(spark, sf_dir):
    x = w.role_words(spark, sf_dir)
    return x.select("conv_id", F.translate("w", "uas", "RST").alias("renamed"), F.length("w").cast("long").alias("n"), F.replace("w", F.lit("uau"), F.lit("+")).alias("shortened"))


@query("op_array_hof", f"SELECT conv_id, length(replace(replace(w, 'a', ''), 's', ''))::BIGINT AS users, contains(w, 's') AS has_system, substr(w, 1, 2) AS head, (length(w) - length(replace(w, 'ua', '')))::BIGINT // 2 AS turns FROM ({_ROLE})")
def op_array_hof(spark, sf_dir):
    x = w.role_words(spark, sf_dir).withColumn("a", w.letters("w"))
    pairs = F.zip_with(F.expr("slice(a, 1, size(a) - 1)"), F.expr("slice(a, 2, size(a) - 1)"), lambda p, q: (p == "u") & (q == "a"))
    return x.select("conv_id", F.size(F.filter("a", lambda c: c == "u")).cast("long").alias("users"), F.exists("a", lambda c: c == "s").alias("has_system"), F.array_join(F.slice("a", 1, 2), "").alias("head"), F.size(F.filter(F.when(F.size("a") > 1, pairs).otherwise(F.array().cast("array<boolean>")), lambda t: t)).cast("long").alias("turns"))


@query("op_udaf_union_words", f"SELECT user_id, string_agg(DISTINCT w, ',' ORDER BY w) AS words FROM ({_DAY}) GROUP BY user_id")
def op_udaf_union_words(spark, sf_dir):
    """Distinct words of each user, by a grouped Python function on rows already made distinct."""
    import pandas as pd

    def one(key, frame):
        return pd.DataFrame({"user_id": [key[0]], "words": [",".join(sorted(frame["w"]))]})

    return w.day_words(spark, sf_dir).select("user_id", "w").distinct().groupBy("user_id").applyInPandas(one, "user_id long, words string")
