"""Every method, variant, baseline and measure as a query over the given tables, with the SQL that it must equal."""

from __future__ import annotations

import dataclasses
from collections.abc import Callable
from datetime import datetime

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from fusekit.operators import detect as D
from fusekit.operators import evaluate as E
from fusekit.operators import fuse as X
from fusekit.operators import match as M
from fusekit.operators import resolve as R
from fusekit.operators import transform as T
from fusekit.plans import algebra as A
from fusekit.plans.statement import create_fused_view, fuse_sql
from fusekit.session import scratch_path, table, written
from fusekit.sources.catalog import SourceCatalog
from fusekit.sources.fixtures import ctes, source
from fusekit.streaming.fuse_stream import replay

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}


def query(name: str, sql: str | None = None):
    def add(f: Query) -> Query:
        QUERIES[name] = f
        if sql is not None:
            ORACLES[name] = sql
        return f

    return add


def with_ctes(names: str, sql: str, recursive: bool = False) -> str:
    return f"WITH {'RECURSIVE ' if recursive else ''}{ctes(*names.split())}{',' if sql.lstrip()[:4] == 'NEXT' else ''}\n{sql.lstrip().removeprefix('NEXT')}"


def crm(spark: SparkSession, sf_dir: str) -> DataFrame:
    return source(spark, sf_dir, "integrated")


def crm_catalog(spark: SparkSession, sf_dir: str, same_names: bool = True) -> SourceCatalog:
    """The two customer sources; with the same column names no matching is needed."""
    catalog = SourceCatalog(spark)
    a, b = source(spark, sf_dir, "crm_a"), source(spark, sf_dir, "crm_b")
    if same_names:
        a = a.withColumnRenamed("a_id", "ref")
        b = b.select(F.col("rec_no").alias("ref"), F.col("client").alias("name"), F.col("country_code").alias("nation"), F.col("saldo").alias("balance"), F.col("industry").alias("segment"))
    catalog.register("crm_a", a, "ref" if same_names else "a_id")
    catalog.register("crm_b", b, "ref" if same_names else "rec_no")
    return catalog


# ---- schema matching

_TOKENS = r"""
ta AS (SELECT a_id AS id, 'a' AS side, concat_ws(' ', lower(name), coalesce(cast(nation AS varchar), ''), coalesce(cast(cast(balance AS decimal(18,2)) AS varchar), ''), lower(coalesce(segment, ''))) AS x FROM crm_a),
tb AS (SELECT rec_no AS id, 'b' AS side, concat_ws(' ', lower(client), lower(coalesce(industry, '')), coalesce(cast(cast(saldo AS decimal(18,2)) AS varchar), ''), coalesce(cast(country_code AS varchar), '')) AS x FROM crm_b),
""" + r"""
tk AS (SELECT id, side, token, count(*) AS tf FROM (SELECT id, side, unnest(string_split_regex(x, '[^\p{L}\p{N}.]+')) AS token FROM (SELECT * FROM ta UNION ALL SELECT * FROM tb)) WHERE token <> '' GROUP BY ALL),
nn AS (SELECT count(*) AS n FROM (SELECT id FROM ta UNION ALL SELECT id FROM tb)),
df AS (SELECT token, count(*) AS df FROM tk GROUP BY token),
rw AS (SELECT id, side, tk.token, df, (1 + ln(tf)) * ln(1 + n / df) AS r FROM tk JOIN df USING (token) CROSS JOIN nn),
w AS (SELECT id, side, token, df, r / sqrt(sum(r * r) OVER (PARTITION BY id, side)) AS w FROM rw)"""
_SEEDS = """,
seeds AS (SELECT x.id AS id_a, y.id AS id_b, round(sum(x.w * y.w), 6) AS score FROM w x JOIN w y ON x.side = 'a' AND y.side = 'b' AND y.token = x.token GROUP BY ALL)"""
_RARE_SEEDS = """,
cand AS (SELECT DISTINCT x.id AS id_a, y.id AS id_b FROM w x JOIN w y ON x.token = y.token AND x.side = 'a' AND y.side = 'b' CROSS JOIN nn WHERE x.df <= greatest(50, n // 100)),
seeds AS (SELECT id_a, id_b, round(sum(x.w * y.w), 6) AS score FROM cand JOIN w x ON x.id = id_a AND x.side = 'a' JOIN w y ON y.id = id_b AND y.side = 'b' AND y.token = x.token GROUP BY id_a, id_b)"""


def _tokens(a: str, b: str, body: str) -> str:
    return with_ctes(f"{a} {b}", "NEXT" + body)


@query("tokens_tfidf", _tokens("crm_a", "crm_b", _TOKENS + " SELECT id AS tuple_id, token, round(w, 6) AS w FROM w"))
def tokens_tfidf(spark, sf_dir):
    a, b = source(spark, sf_dir, "crm_a"), source(spark, sf_dir, "crm_b")
    ta, tb = M.tokens(a, "a_id"), M.tokens(b, "rec_no")
    df, n = M.document_frequency(ta, tb), a.count() + b.count()
    return M.tfidf(ta.unionByName(tb), df, n).select("tuple_id", "token", F.round("w", 6).alias("w"))


@query("seed_pairs_crm", _tokens("crm_a", "crm_b", _TOKENS + _SEEDS + " SELECT * FROM seeds ORDER BY score DESC, id_a, id_b LIMIT 50"))
def seed_pairs_crm(spark, sf_dir):
    return M.seed_candidates(source(spark, sf_dir, "crm_a"), source(spark, sf_dir, "crm_b"), "a_id", "rec_no", 50).limit(50)


_SHOP_TOKENS = """
ta AS (SELECT sku AS id, 'a' AS side, concat_ws(' ', lower(title), lower(brand), cast(size_no AS varchar), cast(cast(price AS decimal(18,2)) AS varchar)) AS x FROM shop_x),
tb AS (SELECT item_no AS id, 'b' AS side, concat_ws(' ', lower(label), lower(maker), cast(cast(cost AS decimal(18,2)) AS varchar), coalesce(cast(dim AS varchar), '')) AS x FROM shop_y),
""" + _TOKENS[_TOKENS.index("\ntk AS") :]


@query("seed_pairs_shop", _tokens("shop_x", "shop_y", _SHOP_TOKENS + _SEEDS + " SELECT * FROM seeds ORDER BY score DESC, id_a, id_b LIMIT 50"))
def seed_pairs_shop(spark, sf_dir):
    return M.seed_candidates(source(spark, sf_dir, "shop_x"), source(spark, sf_dir, "shop_y"), "sku", "item_no", 50).limit(50)


def _ranked_sql(seeds: str, wanted: int, k: int) -> str:
    """Of ``seeds`` (id_a, id_b, score) the best in which no record occurs twice, one after the other."""
    return f"""ranked AS (SELECT *, row_number() OVER (ORDER BY score DESC, id_a, id_b) AS r FROM {seeds} QUALIFY r <= {wanted}),
g AS (SELECT 0::BIGINT AS i, []::BIGINT[] AS ua, []::BIGINT[] AS ub, []::BIGINT[] AS picked UNION ALL
SELECT r, CASE WHEN fits THEN list_append(ua, id_a) ELSE ua END, CASE WHEN fits THEN list_append(ub, id_b) ELSE ub END, CASE WHEN fits THEN list_append(picked, r) ELSE picked END
FROM (SELECT g.*, ranked.r, id_a, id_b, NOT list_contains(ua, id_a) AND NOT list_contains(ub, id_b) AS fits FROM g JOIN ranked ON ranked.r = g.i + 1 WHERE len(picked) < {k})),
one AS (SELECT r, row_number() OVER (ORDER BY r)::INT AS rank FROM (SELECT unnest(picked) AS r FROM (SELECT picked FROM g ORDER BY i DESC LIMIT 1))),
best AS (SELECT id_a, id_b, score, rank FROM one JOIN ranked USING (r))"""


_SAMPLED_SEEDS = _RARE_SEEDS.replace("greatest(50, n // 100)", "greatest(50, n // 100) AND ('0x' || substr(md5(x.token), 1, 5))::BIGINT < 314572")


@query("seed_pairs_sampled", _tokens("crm_a", "crm_b", _TOKENS + _SAMPLED_SEEDS + " SELECT * FROM seeds ORDER BY score DESC, id_a, id_b LIMIT 50"))
def seed_pairs_sampled(spark, sf_dir):
    """The variant for very large sources: a share of the rare tokens, by hash."""
    return M.seed_candidates(source(spark, sf_dir, "crm_a"), source(spark, sf_dir, "crm_b"), "a_id", "rec_no", 50, sample_tokens=0.3).limit(50)


@query("seed_one_to_one", with_ctes("crm_a crm_b", "NEXT" + _TOKENS + _SEEDS + ", " + _ranked_sql("seeds", 400, 20) + " SELECT * FROM best", recursive=True))
def seed_one_to_one(spark, sf_dir):
    return M.seed_duplicates(source(spark, sf_dir, "crm_a"), source(spark, sf_dir, "crm_b"), "a_id", "rec_no", 20)


@query("seeds_three_sources")
def seeds_three_sources(spark, sf_dir):
    got = M.seed_duplicates_multi([("crm_a", source(spark, sf_dir, "crm_a"), "a_id"), ("crm_b", source(spark, sf_dir, "crm_b"), "rec_no"), ("crm_c", source(spark, sf_dir, "crm_c"), "cid")])
    out = None
    for (x, y), d in got.items():
        d = d.select(F.lit(x).alias("left_src"), F.lit(y).alias("right_src"), "*")
        out = d if out is None else out.unionByName(d)
    return out


def _matrix_sql(closeness: str) -> str:
    return _tokens("crm_a", "crm_b", _TOKENS + _SEEDS + rf""",
s10 AS (SELECT * FROM seeds ORDER BY score DESC, id_a, id_b LIMIT 10),
fx AS (SELECT id_a, id_b, unnest(['name', 'nation', 'balance', 'segment']) AS attr, unnest([lower(name), coalesce(cast(nation AS varchar), ''), coalesce(cast(cast(balance AS decimal(18,2)) AS varchar), ''), lower(coalesce(segment, ''))]) AS x FROM s10 JOIN crm_a ON a_id = id_a),
fy AS (SELECT id_a, id_b, unnest(['client', 'industry', 'saldo', 'country_code']) AS attr, unnest([lower(client), lower(coalesce(industry, '')), coalesce(cast(cast(saldo AS decimal(18,2)) AS varchar), ''), coalesce(cast(country_code AS varchar), '')]) AS x FROM s10 JOIN crm_b ON rec_no = id_b),
tx AS (SELECT id_a, id_b, attr, token, count(*) AS tf FROM (SELECT id_a, id_b, attr, unnest(string_split_regex(x, '[^\p{{L}}\p{{N}}.]+')) AS token FROM fx) WHERE token <> '' GROUP BY ALL),
ty AS (SELECT id_a, id_b, attr, token, count(*) AS tf FROM (SELECT id_a, id_b, attr, unnest(string_split_regex(x, '[^\p{{L}}\p{{N}}.]+')) AS token FROM fy) WHERE token <> '' GROUP BY ALL),
rx AS (SELECT tx.*, (1 + ln(tf)) * ln(1 + n / df) AS r FROM tx JOIN df USING (token) CROSS JOIN nn), ry AS (SELECT ty.*, (1 + ln(tf)) * ln(1 + n / df) AS r FROM ty JOIN df USING (token) CROSS JOIN nn),
wx AS (SELECT *, r / sqrt(sum(r * r) OVER (PARTITION BY id_a, id_b, attr)) AS w FROM rx), wy AS (SELECT *, r / sqrt(sum(r * r) OVER (PARTITION BY id_a, id_b, attr)) AS w FROM ry),
nr AS (SELECT wx.id_a, wx.id_b, wx.attr AS la, wy.attr AS ra, wx.token AS t, wy.token AS o, wx.w AS w, wy.w AS v, {closeness} AS c FROM wx JOIN wy ON wx.id_a = wy.id_a AND wx.id_b = wy.id_b),
cl AS (SELECT * FROM nr WHERE c >= 0.9 QUALIFY row_number() OVER (PARTITION BY id_a, id_b, la, ra, t ORDER BY c DESC, o) = 1),
sc AS (SELECT id_a, id_b, la, ra, sum(w * v * c) AS s FROM cl GROUP BY ALL)
SELECT fx.attr AS left_attr, fy.attr AS right_attr, round(sum(coalesce(s, 0)) / count(*), 6) AS score FROM fx JOIN fy ON fx.id_a = fy.id_a AND fx.id_b = fy.id_b
LEFT JOIN sc ON sc.id_a = fx.id_a AND sc.id_b = fx.id_b AND la = fx.attr AND ra = fy.attr GROUP BY 1, 2""")


def _matrix(spark, sf_dir, inner: str, **options):
    a, b = source(spark, sf_dir, "crm_a"), source(spark, sf_dir, "crm_b")
    return M.similarity_matrix(a, b, "a_id", "rec_no", M.seed_candidates(a, b, "a_id", "rec_no", 10).limit(10), inner, **options)


@query("matrix_lev_crm", _matrix_sql("1 - levenshtein(wx.token, wy.token) / greatest(length(wx.token), length(wy.token))"))
def matrix_lev_crm(spark, sf_dir):
    return _matrix(spark, sf_dir, "lev")


@query("matrix_jaro_winkler_crm", _matrix_sql("jaro_winkler_similarity(wx.token, wy.token)"))
def matrix_jaro_winkler_crm(spark, sf_dir):
    return _matrix(spark, sf_dir, "jaro_winkler")


def _assigned_sql(cells: str, left: list[str], right: list[str], least: float = 0.0, origin: str = "optimal") -> str:
    """The assignment of most total weight among all, by trying each; ``cells`` are CTEs that end in m(left_attr, right_attr, score)."""
    names = [f"x{i}" for i in range(len(left))]
    each = ", ".join(f"(SELECT {i} AS i, r, coalesce(score, 0) AS score FROM rights LEFT JOIN m ON left_attr = '{a}' AND right_attr = r) {n}" for i, (a, n) in enumerate(zip(left, names)))
    apart = " AND ".join(f"{a}.r <> {b}.r" for k, a in enumerate(names) for b in names[k + 1 :])
    picks = ", ".join(f"struct_pack(l := '{a}', r := {n}.r, s := {n}.score)" for a, n in zip(left, names))
    return f"""{cells}, rights AS (SELECT unnest({right!r}) AS r),
top AS (SELECT [{picks}] AS p FROM {each} WHERE {apart} ORDER BY round({" + ".join(n + ".score" for n in names)}, 9) DESC, {" + ".join(f"{n}.score * {n}.score" for n in names)} DESC LIMIT 1)
SELECT 'crm_a' AS left_src, [x.l] AS left_attrs, 'crm_b' AS right_src, [x.r] AS right_attrs, x.s AS score, '{origin}' AS origin FROM (SELECT unnest(p) AS x FROM top) WHERE x.s > 0 AND x.s >= {least}"""


_LEV = "1 - levenshtein(wx.token, wy.token) / greatest(length(wx.token), length(wy.token))"
_LEFT, _RIGHT = ["balance", "name", "nation", "segment"], ["client", "country_code", "industry", "saldo"]


def _matrix_cells(seeds: int = 10) -> str:
    whole = _matrix_sql(_LEV).replace("LIMIT 10)", f"LIMIT {seeds})")
    at = whole.rindex("SELECT fx.attr AS left_attr")
    return whole[:at].rstrip() + ", m AS (" + whole[at:] + ")"


@query("assign_crm", _assigned_sql(_matrix_cells(), _LEFT, _RIGHT))
def assign_crm(spark, sf_dir):
    return M.as_table(spark, M.assign(_matrix(spark, sf_dir, "lev")), "crm_a", "crm_b")


@query("assign_greedy_crm", _matrix_cells().replace("WITH ", "WITH RECURSIVE ", 1) + """, o AS (SELECT *, row_number() OVER (ORDER BY score DESC, left_attr, right_attr) AS r FROM m WHERE score > 0),
h AS (SELECT 0::BIGINT AS i, []::VARCHAR[] AS l, []::VARCHAR[] AS t, []::BIGINT[] AS picked UNION ALL
SELECT o.r, CASE WHEN fits THEN list_append(l, left_attr) ELSE l END, CASE WHEN fits THEN list_append(t, right_attr) ELSE t END, CASE WHEN fits THEN list_append(picked, o.r) ELSE picked END
FROM (SELECT h.*, o.r, left_attr, right_attr, NOT list_contains(l, left_attr) AND NOT list_contains(t, right_attr) AS fits FROM h JOIN o ON o.r = h.i + 1) o)
SELECT 'crm_a' AS left_src, [left_attr] AS left_attrs, 'crm_b' AS right_src, [right_attr] AS right_attrs, score, 'greedy' AS origin FROM o WHERE r IN (SELECT unnest(picked) FROM (SELECT picked FROM h ORDER BY i DESC LIMIT 1))""")
def assign_greedy_crm(spark, sf_dir):
    return M.as_table(spark, M.assign(_matrix(spark, sf_dir, "lev"), "greedy"), "crm_a", "crm_b")


@query("corr_pruned", _assigned_sql(_matrix_cells(), _LEFT, _RIGHT, 0.3))
def corr_pruned(spark, sf_dir):
    return M.as_table(spark, M.prune(M.assign(_matrix(spark, sf_dir, "lev"))), "crm_a", "crm_b")


@query("corr_edited", _assigned_sql(_matrix_cells(), _LEFT, _RIGHT, 0.3) + " AND x.l <> 'segment' AND x.r <> 'industry' UNION ALL SELECT 'crm_a', ['segment'], 'crm_b', ['industry'], 1.0, 'user'")
def corr_edited(spark, sf_dir):
    found = M.prune(M.assign(_matrix(spark, sf_dir, "lev")))
    edits = {"crm_b": {"drop": [(("segment",), ("industry",))], "add": [T.Correspondence(("segment",), ("industry",), 1.0)]}}
    return M.as_table(spark, M.edit_many({"crm_b": found}, edits)["crm_b"], "crm_a", "crm_b")


@query("match_single_seed", _assigned_sql(_matrix_cells(1), _LEFT, _RIGHT, 0.3))
def match_single_seed(spark, sf_dir):
    a, b = source(spark, sf_dir, "crm_a"), source(spark, sf_dir, "crm_b")
    return M.as_table(spark, M.match(a, b, "a_id", "rec_no", k=1), "crm_a", "crm_b")


@query("match_complex_crm")
def match_complex_crm(spark, sf_dir):
    a, c = source(spark, sf_dir, "crm_a"), source(spark, sf_dir, "crm_c")
    return M.as_table(spark, M.match_complex(a, c, "a_id", "cid", M.seed_duplicates(a, c, "a_id", "cid", 8)), "crm_a", "crm_c")


def schema_catalog(spark, sf_dir) -> SourceCatalog:
    catalog = crm_catalog(spark, sf_dir, same_names=False)
    catalog.register("a_orders", source(spark, sf_dir, "a_orders"), "o_id")
    catalog.register("b_purchases", source(spark, sf_dir, "b_purchases"), "p_no")
    catalog.relate("a_orders", "a_ref", "crm_a", "a_id")
    catalog.relate("b_purchases", "client_ref", "crm_b", "rec_no")
    return catalog


@query("match_crawl_crm")
def match_crawl_crm(spark, sf_dir):
    out = None
    for (x, y), corr in M.match_crawl(schema_catalog(spark, sf_dir), ("crm_a", "crm_b"), min_table_score=0.2).items():
        one = M.as_table(spark, corr, x, y)
        out = one if out is None else out.unionByName(one)
    return out


@query("match_children_crm")
def match_children_crm(spark, sf_dir):
    rows = [(g.left, g.right, g.score, len(g.correspondences)) for g in M.match_children(schema_catalog(spark, sf_dir), "crm_a", "crm_b", min_table_score=0.0)]
    return spark.createDataFrame(rows, "left_table string, right_table string, score double, n_correspondences int")


_A5, _B5 = ["a_id", *_LEFT], ["client", "country_code", "industry", "rec_no", "saldo"]


@query("match_labels_crm", _assigned_sql(f"WITH m AS (SELECT l AS left_attr, r AS right_attr, round(jaro_winkler_similarity(l, r), 6) AS score FROM (SELECT unnest({_A5!r}) AS l), (SELECT unnest({_B5!r}) AS r))", _A5, _B5, 0.4))
def match_labels_crm(spark, sf_dir):
    (a, _), (b, _) = M.described(source(spark, sf_dir, "crm_a"), "a_id"), M.described(source(spark, sf_dir, "crm_b"), "rec_no")
    return M.as_table(spark, M.match_labels(a, b, 0.4), "crm_a", "crm_b")


@query("match_metadata_crm", _assigned_sql("""WITH a AS (SELECT * FROM (VALUES ('a_id', 'n', true, 0), ('name', 's', false, 1), ('nation', 'n', false, 2), ('balance', 'n', false, 3), ('segment', 's', false, 4)) v(l, k, key, i)),
b AS (SELECT * FROM (VALUES ('rec_no', 'n', true, 0), ('client', 's', false, 1), ('industry', 's', false, 2), ('saldo', 'n', false, 3), ('country_code', 'n', false, 4)) v(r, k, key, i)),
m AS (SELECT l AS left_attr, r AS right_attr, CASE WHEN a.k = b.k AND a.key = b.key THEN round(0.9 + 0.1 * (1 - abs(a.i / 5.0 - b.i / 5.0)), 6)::DOUBLE ELSE 0.0 END AS score FROM a, b)""", _A5, _B5, 0.3))
def match_metadata_crm(spark, sf_dir):
    (a, key_a), (b, key_b) = M.described(source(spark, sf_dir, "crm_a"), "a_id"), M.described(source(spark, sf_dir, "crm_b"), "rec_no")
    return M.as_table(spark, M.match_metadata(a, b, key_a, key_b), "crm_a", "crm_b")


_LONG = """SELECT DISTINCT attr, v FROM (SELECT unnest([{names}]) AS attr, unnest([{values}]) AS v FROM {table}) WHERE v <> ''"""


_OVERLAP = with_ctes(
    "crm_a crm_b", "NEXT x AS (" + _LONG.format(names="'a_id', 'name', 'nation', 'balance', 'segment'", values="cast(a_id AS varchar), lower(name), cast(nation AS varchar), cast(cast(balance AS decimal(18,2)) AS varchar), lower(segment)", table="crm_a") + "), y AS ("
        + _LONG.format(names="'rec_no', 'client', 'industry', 'saldo', 'country_code'", values="cast(rec_no AS varchar), lower(client), lower(industry), cast(cast(saldo AS decimal(18,2)) AS varchar), cast(country_code AS varchar)", table="crm_b")
        + """), c AS (SELECT x.attr AS l, y.attr AS r, count(*) AS n FROM x JOIN y USING (v) GROUP BY ALL)
SELECT l AS left_attr, r AS right_attr, round(n / ((SELECT count(*) FROM x WHERE attr = l) + (SELECT count(*) FROM y WHERE attr = r) - n), 6) AS score FROM c""",
)


@query("value_overlap_crm", _OVERLAP)
def value_overlap_crm(spark, sf_dir):
    return M.value_overlap(source(spark, sf_dir, "crm_a"), source(spark, sf_dir, "crm_b"))


@query("match_profiles_crm", _assigned_sql(_OVERLAP[: _OVERLAP.rindex("SELECT l AS left_attr")].rstrip() + ", m AS (" + _OVERLAP[_OVERLAP.rindex("SELECT l AS left_attr") :] + ")", _A5, _B5, 0.1))
def match_profiles_crm(spark, sf_dir):
    return M.as_table(spark, M.match_profiles(source(spark, sf_dir, "crm_a"), source(spark, sf_dir, "crm_b")), "crm_a", "crm_b")


# ---- transformation

_C = T.Correspondence
CRM_TRUTH = [_C(("name",), ("client",)), _C(("nation",), ("country_code",)), _C(("balance",), ("saldo",)), _C(("segment",), ("industry",))]


@query("outer_union_crm", with_ctes("integrated", "SELECT tuple_id, source_id, source_ord, CASE WHEN source_id = 'crm_a' THEN ref END AS a_id, CASE WHEN source_id = 'crm_b' THEN ref END AS rec_no, name, nation, balance, segment FROM integrated"))
def outer_union_crm(spark, sf_dir):
    return T.integrate([("crm_a", source(spark, sf_dir, "crm_a"), "a_id"), ("crm_b", source(spark, sf_dir, "crm_b"), "rec_no")], {"crm_b": CRM_TRUTH})


@query("outer_union_three", with_ctes("integrated crm_c", """SELECT tuple_id, source_id, source_ord, CASE WHEN source_id = 'crm_a' THEN ref END AS a_id, CASE WHEN source_id = 'crm_b' THEN ref END AS rec_no, NULL::BIGINT AS cid, name, nation, balance, segment FROM integrated
UNION ALL SELECT concat('crm_c:', cast(cid AS varchar)), 'crm_c', 2, NULL, NULL, cid, concat(first_name, ' ', last_name), NULL, NULL, sector FROM crm_c"""))
def outer_union_three(spark, sf_dir):
    """The third source gives the name in two columns: an n:1 correspondence is concatenated."""
    corr = {"crm_b": CRM_TRUTH, "crm_c": [_C(("name",), ("first_name", "last_name")), _C(("segment",), ("sector",))]}
    return T.integrate([("crm_a", source(spark, sf_dir, "crm_a"), "a_id"), ("crm_b", source(spark, sf_dir, "crm_b"), "rec_no"), ("crm_c", source(spark, sf_dir, "crm_c"), "cid")], corr)


# ---- detection


@query("descr_default", ORACLES["outer_union_crm"].replace("SELECT tuple_id, source_id", ", o AS (SELECT tuple_id, source_id", 1).rstrip() + """), given AS (SELECT source_id, count(*) AS n, unnest(['a_id', 'rec_no', 'name', 'nation', 'balance', 'segment']) AS attribute, unnest([count(a_id), count(rec_no), count(name), count(nation), count(balance), count(segment)]) AS given FROM o GROUP BY source_id)
SELECT attribute FROM given GROUP BY attribute HAVING min(given) > 0 AND 1 - sum(given) / sum(n) <= 0.9""")
def descr_default(spark, sf_dir):
    rows = outer_union_crm(spark, sf_dir)
    return spark.createDataFrame([(c,) for c in D.select_descriptions(rows)], "attribute string")


_SCORES = " UNION ALL ".join(f"SELECT '{c}' AS attribute, true AS usable, round(1 - count({c}) / count(*), 6) AS null_share, round(count(DISTINCT {c}) / greatest(count({c}), 1), 6) AS distinctness FROM integrated" for c in ("ref", "name", "nation", "balance", "segment"))


@query("descr_edited", ORACLES["descr_default"].replace("<= 0.9", "<= 0.05 AND attribute <> 'balance'") + " UNION ALL SELECT 'rec_no'")
def descr_edited(spark, sf_dir):
    """Few missing values only; a user then drops one attribute and adds another."""
    rows = outer_union_crm(spark, sf_dir)
    chosen = D.select_descriptions(rows, policy=D.SelectionPolicy(max_null_share=0.05))
    return spark.createDataFrame([(c,) for c in D.with_descriptions(chosen, add=["rec_no"], drop=["balance"])], "attribute string")


@query("descr_scores", with_ctes("integrated", _SCORES))
def descr_scores(spark, sf_dir):
    return D.score_attributes(crm(spark, sf_dir))


@query("child_sets", with_ctes("crm_a a_orders", "SELECT a_id, o.days, o.states FROM crm_a LEFT JOIN (SELECT a_ref, list_sort(list(DISTINCT cast(placed_on AS date))) AS days, list_sort(list(DISTINCT state)) AS states FROM a_orders GROUP BY a_ref) o ON a_ref = a_id"))
def child_sets(spark, sf_dir):
    kids = source(spark, sf_dir, "a_orders").withColumn("day", F.col("placed_on").cast("date"))
    return D.child_descriptions(source(spark, sf_dir, "crm_a"), kids, "a_id", "a_ref", {"days": "day", "states": "state"}).select("a_id", "days", "states")


def _idf_sql(c: str, near: str) -> str:
    return f"""i_{c} AS (SELECT u.v, ln((SELECT count(*) FROM integrated) / sum(o.c)) AS w, sum(o.c)::BIGINT AS n FROM (SELECT DISTINCT {c} AS v FROM integrated WHERE {c} IS NOT NULL) u
JOIN (SELECT {c} AS v, count(*) AS c FROM integrated WHERE {c} IS NOT NULL GROUP BY {c}) o ON {near} GROUP BY u.v)"""


_EDIT = "1 - levenshtein(u.v, o.v) / greatest(length(u.v), length(o.v)) >= 0.8"
_NUM = "CASE WHEN greatest(abs(u.v), abs(o.v)) = 0 THEN 1 ELSE 1 - least(1, abs(u.v - o.v) / greatest(abs(u.v), abs(o.v))) END >= 0.8"
_NEAR = {"name": _EDIT, "segment": _EDIT, "nation": _NUM, "balance": _NUM}
_S_EDIT = "1 - levenshtein(x.{c}, y.{c}) / greatest(length(x.{c}), length(y.{c}))"
_S_NUM = "CASE WHEN greatest(abs(x.{c}), abs(y.{c})) = 0 THEN 1.0 ELSE 1 - least(1.0, abs(x.{c} - y.{c}) / greatest(abs(x.{c}), abs(y.{c}))) END"
_ATTRS = ("name", "nation", "balance", "segment")


def _sim_parts() -> str:
    cells = []
    for c in _ATTRS:
        s = (_S_EDIT if c in ("name", "segment") else _S_NUM).format(c=c)
        cells.append(f"CASE WHEN x.{c} IS NULL OR y.{c} IS NULL THEN 0.0::DOUBLE ELSE least(x.w_{c}, y.w_{c}) END AS w_{c}, CASE WHEN x.{c} IS NULL OR y.{c} IS NULL THEN 0.0::DOUBLE ELSE ({s})::DOUBLE END AS s_{c}")
    return ", ".join(cells)


def _pairs_sql(idf: bool = True, join: str = "x.tuple_id < y.tuple_id") -> str:
    weights = [_idf_sql(c, _NEAR[c]) for c in _ATTRS] if idf else []
    ws = ", ".join(f"i_{c}.w AS w_{c}" if idf else f"1.0::DOUBLE AS w_{c}" for c in _ATTRS)
    joins = " ".join(f"LEFT JOIN i_{c} ON i_{c}.v = t.{c}" for c in _ATTRS) if idf else ""
    top = " + ".join(f"CASE WHEN s_{c} >= 0.8 THEN w_{c} * s_{c} ELSE 0.0 END" for c in _ATTRS)
    bottom = " + ".join(f"w_{c}" for c in _ATTRS)
    parts = [*weights, f"wr AS (SELECT t.*, row_number() OVER (ORDER BY name, tuple_id) AS rn, {ws} FROM integrated t {joins})", f"cells AS (SELECT x.tuple_id AS a, y.tuple_id AS b, {_sim_parts()} FROM wr x JOIN wr y ON {join})"]
    parts.append(f"sims AS (SELECT least(a, b) AS id1, greatest(a, b) AS id2, round(CASE WHEN {bottom} > 0 THEN ({top}) / ({bottom}) ELSE 0.0 END, 6) AS sim FROM cells)")
    return "NEXT" + ",\n".join(parts)


for _c in ("name", "segment", "balance"):

    def _soft_idf(spark, sf_dir, c=_c):
        rows = crm(spark, sf_dir)
        return D.soft_idf(rows, D.Attribute(c), rows.count()).select("value", "n_similar", F.round("w", 6).alias("w"))

    query(f"soft_idf_{_c}", with_ctes("integrated", f"NEXT{_idf_sql(_c, _NEAR[_c])} SELECT v AS value, n AS n_similar, round(greatest(w, 0), 6) AS w FROM i_{_c}"))(_soft_idf)


@query("soft_idf_hard", with_ctes("integrated", "SELECT segment AS value, count(*) AS n_similar, round(ln((SELECT count(*) FROM integrated) / count(*)), 6) AS w FROM integrated WHERE segment IS NOT NULL GROUP BY segment"))
def soft_idf_hard(spark, sf_dir):
    rows = crm(spark, sf_dir)
    return D.soft_idf(rows, D.Attribute("segment"), rows.count(), "hard").select("value", "n_similar", F.round("w", 6).alias("w"))


_POSSIBLE = with_ctes("integrated", _pairs_sql() + " SELECT id1, id2, sim FROM sims WHERE sim >= 0.5")


def possible_pairs(rows: DataFrame, config: D.Config, mode: str, limit: int = 50_000) -> DataFrame:
    """Pairs with sim >= theta_poss by the mode; beyond ``limit`` rows, where all and filtered refuse, by the blocked
    one, which loses none of them."""
    if mode in ("all", "filtered"):
        mode = mode if rows.count() <= limit else "blocked"
    return D.compare(rows, config, mode).filter(F.col("sim") >= config.theta_poss)


def _pairs(mode: str, config: D.Config = D.CRM):
    return lambda spark, sf_dir: possible_pairs(crm(spark, sf_dir), config, mode)


for _mode in ("all", "filtered", "blocked"):
    query(f"pairs_{_mode}" if _mode != "all" else "pairs_all_sim", _POSSIBLE)(_pairs(_mode))


@query("pairs_classified", with_ctes("integrated", _pairs_sql() + " SELECT id1, id2, sim, CASE WHEN sim > 0.6 THEN 'sure' ELSE 'possible' END AS class FROM sims WHERE sim >= 0.5"))
def pairs_classified(spark, sf_dir):
    return D.classify(_pairs("blocked")(spark, sf_dir), 0.6, 0.5)


@query("snm_pairs", with_ctes("integrated", _pairs_sql(join="y.rn > x.rn AND y.rn < x.rn + 5") + " SELECT id1, id2, sim FROM sims"))
def snm_pairs(spark, sf_dir):
    return D.compare(crm(spark, sf_dir), D.CRM, "sorted_neighborhood", key="name", window=5)


@query("uniform_linkage", with_ctes("integrated", _pairs_sql(idf=False) + " SELECT id1, id2, sim FROM sims WHERE sim >= 0.9"))
def uniform_linkage(spark, sf_dir):
    config = dataclasses.replace(D.linkage_config(D.CRM), theta_poss=0.9, theta_sure=0.95)
    return possible_pairs(crm(spark, sf_dir), config, "filtered")


@query("lsh_documents")
def lsh_documents(spark, sf_dir):
    """Candidates by whole texts: the least id of each bucket with each of its others."""
    docs = table(spark, sf_dir, "documents").select(F.col("doc_id").cast("string").alias("tuple_id"), "text")
    return D.lsh_pairs(docs, "text", bands=8, rows_a_band=4, shingle=24, to_least=True)


_CLOSURE = """, e AS (SELECT id1 AS a, id2 AS b FROM sims WHERE sim > 0.6), u AS (SELECT a, b FROM e UNION ALL SELECT b, a FROM e),
r(v, m) AS (SELECT tuple_id, tuple_id FROM integrated UNION SELECT u.b, r.m FROM r JOIN u ON u.a = r.v WHERE r.m < u.b),
obj AS (SELECT v AS tuple_id, min(m) AS object_id FROM r GROUP BY v)"""


@query("object_ids", with_ctes("integrated", _pairs_sql() + _CLOSURE + " SELECT tuple_id, object_id FROM obj", recursive=True))
def object_ids(spark, sf_dir):
    return D.detect(crm(spark, sf_dir), D.CRM).rows.select("tuple_id", "object_id")


@query("review_queue", with_ctes("integrated", _pairs_sql() + " SELECT id1, id2, sim, 'possible' AS class FROM sims WHERE sim BETWEEN 0.5 AND 0.6"))
def review_queue(spark, sf_dir):
    # written, here and below: what follows would compare the pairs anew each time that it reads them
    return D.review_queue(written(pairs_classified(spark, sf_dir), "classified"))


@query("review_applied", with_ctes("integrated", _pairs_sql() + " SELECT id1, id2, sim, CASE WHEN sim > 0.6 THEN 'sure' WHEN id1 LIKE '%7' THEN 'sure' WHEN sim < 0.55 THEN 'non' ELSE 'possible' END AS class FROM sims WHERE sim >= 0.5"))
def review_applied(spark, sf_dir):
    """Every possible pair whose first id ends in 7 is accepted by hand, and the user stops at 0.55."""
    classified = written(pairs_classified(spark, sf_dir), "classified")
    decisions = classified.filter("class = 'possible' AND id1 LIKE '%7'").select("id1", "id2", F.lit(True).alias("is_duplicate"))
    return D.apply_decisions(classified, decisions, reject_below=0.55)


@query("cluster_edits", with_ctes("integrated", _pairs_sql() + " SELECT id1, id2 FROM sims WHERE sim > 0.6 AND NOT (id1 LIKE '%3' AND sim < 0.9) UNION SELECT id1, id2 FROM sims WHERE sim BETWEEN 0.55 AND 0.6"))
def cluster_edits(spark, sf_dir):
    c = written(pairs_classified(spark, sf_dir), "classified")
    sure, _ = D.edit_clusters(c.filter("class = 'sure'"), c.filter("class = 'possible' AND sim >= 0.55"), c.filter("class = 'sure' AND id1 LIKE '%3' AND sim < 0.9"))
    return sure


def _kin_sql(name: str, day: str) -> str:
    """`_pairs_sql` with the sets of the children's days and amounts: common elements are similar, what is left
    on both sides contradicts in order of weight."""
    plain = _pairs_sql().replace("integrated", "kin")
    sets = []
    for c in ("day", "amount"):
        sets.append(f"""e_{c} AS (SELECT DISTINCT p, {c} AS v FROM kids JOIN kin ON p = tuple_id WHERE {c} IS NOT NULL), w_{c} AS (SELECT v, greatest(ln((SELECT count(*) FROM kin) / count(*)), 0) AS w FROM e_{c} GROUP BY v),
l_{c} AS (SELECT p, list({{'v': v, 'w': w}}) AS el, list(v) AS vs FROM e_{c} JOIN w_{c} USING (v) GROUP BY p), m_{c} AS (SELECT x.p AS a, y.p AS b, sum(w) AS s FROM e_{c} x JOIN e_{c} y USING (v) JOIN w_{c} USING (v) WHERE x.p < y.p GROUP BY ALL),
k_{c} AS (SELECT x.p AS a, y.p AS b, list_sort(list_transform(list_filter(x.el, lambda e: NOT list_contains(y.vs, e.v)), lambda e: e.w)) AS p, list_sort(list_transform(list_filter(y.el, lambda e: NOT list_contains(x.vs, e.v)), lambda e: e.w)) AS q FROM l_{c} x JOIN l_{c} y ON x.p < y.p),
t_{c} AS (SELECT k.a, k.b, coalesce(m.s, 0.0) AS s, coalesce(list_sum(list_transform(range(1, least(len(p), len(q)) + 1), lambda i: least(p[i], q[i]))), 0.0) AS against FROM k_{c} k LEFT JOIN m_{c} m ON m.a = k.a AND m.b = k.b)""")
    top = " + ".join(f"CASE WHEN s_{c} >= 0.8 THEN w_{c} * s_{c} ELSE 0.0 END" for c in _ATTRS) + " + coalesce(d.s, 0.0) + coalesce(m.s, 0.0)"
    bottom = " + ".join(f"w_{c}" for c in _ATTRS) + " + coalesce(d.s + d.against, 0.0) + coalesce(m.s + m.against, 0.0)"
    sims = f"sims AS (SELECT a AS id1, b AS id2, round(CASE WHEN {bottom} > 0 THEN ({top}) / ({bottom}) ELSE 0.0 END, 6) AS sim FROM cells LEFT JOIN t_day d USING (a, b) LEFT JOIN t_amount m USING (a, b))"
    return f"""NEXT kin AS (SELECT * REPLACE ({name} AS name) FROM integrated),
kids AS (SELECT 'crm_a:' || a_ref AS p, {day.format('placed_on')} AS day, cast(cast(amount AS decimal(18,2)) AS varchar) AS amount FROM a_orders UNION ALL SELECT 'crm_b:' || client_ref, {day.format('bought')}, cast(cast(total AS decimal(18,2)) AS varchar) FROM b_purchases),
{", ".join(sets)}, {plain.removeprefix("NEXT")[: plain.index("sims AS (") - 4].rstrip().rstrip(",")}, {sims}"""


@query("children_detection", with_ctes("integrated a_orders b_purchases", _kin_sql("CASE WHEN source_id = 'crm_b' AND ref % 3 = 0 THEN NULL ELSE name END", "strftime({}, '%Y-%m-%d')") + " SELECT id1, id2, sim FROM sims WHERE sim >= 0.5"))
def children_detection(spark, sf_dir):
    """Pairs of customers by own attributes and the order days and totals of their children."""
    return D.compare(crm_with_children(spark, sf_dir), children_config(True), "blocked").filter("sim >= 0.5")


def crm_with_children(spark, sf_dir, blank_names: bool = True) -> DataFrame:
    rows = crm(spark, sf_dir)
    if blank_names:
        rows = rows.withColumn("name", F.when((F.col("source_id") == "crm_b") & (F.col("ref") % 3 == 0), None).otherwise(F.col("name")))
    a = source(spark, sf_dir, "a_orders").select(F.concat(F.lit("crm_a:"), F.col("a_ref").cast("string")).alias("parent"), F.col("placed_on").cast("date").cast("string").alias("day"), F.col("amount").cast("decimal(18,2)").cast("string").alias("amount"))
    b = source(spark, sf_dir, "b_purchases").select(F.concat(F.lit("crm_b:"), F.col("client_ref").cast("string")).alias("parent"), F.col("bought").cast("date").cast("string").alias("day"), F.col("total").cast("decimal(18,2)").cast("string").alias("amount"))
    return D.child_descriptions(rows, a.unionByName(b), "tuple_id", "parent", {"days": "day", "amounts": "amount"})


def children_config(children: bool) -> D.Config:
    extra = (D.Attribute("days", 0.99, True), D.Attribute("amounts", 0.99, True)) if children else ()
    return D.Config((*D.CRM.attributes, *extra))


# ---- fusion

_ORD = "source_ord::VARCHAR || '|' || tuple_id"
_VOTE = "(SELECT name, segment, count(*) AS n FROM integrated WHERE segment IS NOT NULL GROUP BY name, segment QUALIFY row_number() OVER (PARTITION BY name ORDER BY count(*) DESC, segment) = 1)"
#: Function name -> column, resolver, DuckDB expression over the group.
FUNCTIONS: dict[str, tuple[str, Callable[[], R.Resolver], str]] = {
    "max": ("balance", R.Max, "max(balance)"), "min": ("balance", R.Min, "min(balance)"), "count": ("segment", R.Count, "count(segment)"),
    "sum": ("balance", R.Sum, "round(sum(balance), 2)"), "avg": ("balance", R.Avg, "round(avg(balance), 7)"), "median": ("balance", R.Median, "round(quantile_cont(balance, 0.5), 7)"), "stddev": ("balance", R.Stddev, "round(stddev_samp(balance), 4)"),
    "group": ("segment", R.Group, "coalesce(list_sort(list(DISTINCT segment) FILTER (segment IS NOT NULL)), [])"),
    "shortest": ("segment", R.Shortest, "substr(min(lpad(length(segment)::VARCHAR, 6, '0') || segment), 7)"), "longest": ("segment", R.Longest, "substr(min(lpad((9999 - length(segment))::VARCHAR, 6, '0') || segment), 7)"),
    "first": ("segment", R.First, f"arg_min_null(segment, {_ORD})"), "last": ("segment", R.Last, f"arg_max_null(segment, {_ORD})"), "coalesce": ("segment", R.Coalesce, f"arg_min(segment, {_ORD}) FILTER (segment IS NOT NULL)"),
    "choose": ("segment", lambda: R.Choose("crm_b"), f"arg_min(segment, {_ORD}) FILTER (segment IS NOT NULL AND source_id = 'crm_b')"),
    "trust": ("segment", lambda: R.Trust(["crm_b", "crm_a"]), f"arg_min(segment, CASE source_id WHEN 'crm_b' THEN 1 ELSE 2 END::VARCHAR || {_ORD}) FILTER (segment IS NOT NULL)"),
    "by_attr": ("segment", lambda: R.ByAttr("balance"), f"(list_sort(list({{'b': balance, 'o': {_ORD}, 'v': segment}}) FILTER (segment IS NOT NULL))[1]).v"),
}
_ROUNDED = {"sum": 2, "avg": 7, "median": 7, "stddev": 4}

for _name, (_column, _make, _sql) in FUNCTIONS.items():

    def _fused(spark, sf_dir, name=_name, column=_column, make=_make):
        out = X.fuse(crm(spark, sf_dir), "name", {"value": (column, make())}, columns=[])
        return out.withColumn("value", F.round("value", _ROUNDED[name])) if name in _ROUNDED else out

    query(f"fuse_{_name}", with_ctes("integrated", f"SELECT name, {_sql} AS value FROM integrated GROUP BY name"))(_fused)


@query("fuse_vote", with_ctes("integrated", f"SELECT n.name, v.segment AS value FROM (SELECT DISTINCT name FROM integrated) n LEFT JOIN {_VOTE} v USING (name)"))
def fuse_vote(spark, sf_dir):
    return X.fuse(crm(spark, sf_dir), "name", {"value": ("segment", R.Vote())}, columns=[])


@query("fuse_vote_two_level", with_ctes("integrated", f"SELECT n.name, v.segment FROM (SELECT DISTINCT name FROM integrated) n LEFT JOIN {_VOTE} v USING (name)"))
def fuse_vote_two_level(spark, sf_dir):
    return X.fuse_votes(crm(spark, sf_dir), "name", ["segment"])


@query("fuse_vote_salted", with_ctes("integrated", f"SELECT n.name, n.balance, v.segment FROM (SELECT name, max(balance) AS balance FROM integrated GROUP BY name) n LEFT JOIN {_VOTE} v USING (name)"))
def fuse_vote_salted(spark, sf_dir):
    return X.fuse(crm(spark, sf_dir), "name", {"balance": R.Max(), "segment": R.Vote()}, columns=[], salts=16)


@query("fuse_weighted_vote", with_ctes("integrated", "SELECT n.name, v.segment AS value FROM (SELECT DISTINCT name FROM integrated) n LEFT JOIN (SELECT name, segment, sum(CASE source_id WHEN 'crm_a' THEN 2.5 ELSE 1.0 END) AS s FROM integrated WHERE segment IS NOT NULL GROUP BY name, segment QUALIFY row_number() OVER (PARTITION BY name ORDER BY sum(CASE source_id WHEN 'crm_a' THEN 2.5 ELSE 1.0 END) DESC, segment) = 1) v USING (name)"))
def fuse_weighted_vote(spark, sf_dir):
    return X.fuse(crm(spark, sf_dir), "name", {"value": ("segment", R.WeightedVote({"crm_a": 2.5, "crm_b": 1.0}))}, columns=[])


@query("fuse_global_vote", with_ctes("integrated", "NEXT g AS (SELECT segment, count(*) AS n FROM integrated WHERE segment IS NOT NULL GROUP BY segment) SELECT i.name, (list_sort(list({'n': -g.n, 'v': i.segment}) FILTER (i.segment IS NOT NULL))[1]).v AS value FROM integrated i LEFT JOIN g USING (segment) GROUP BY i.name"))
def fuse_global_vote(spark, sf_dir):
    return X.fuse(X.with_global_counts(crm(spark, sf_dir), "segment", "share"), "name", {"value": ("segment", R.GlobalVote("share"))}, columns=[])


@query("fuse_nearest_to_mean", with_ctes("integrated", "NEXT m AS (SELECT avg(balance) AS m FROM integrated) SELECT name, (list_sort(list({'d': abs(balance - m), 'v': balance}) FILTER (balance IS NOT NULL))[1]).v AS value FROM integrated CROSS JOIN m GROUP BY name"))
def fuse_nearest_to_mean(spark, sf_dir):
    return X.fuse(X.with_global_mean(crm(spark, sf_dir), "balance", "mean"), "name", {"value": ("balance", R.NearestToMean("mean"))}, columns=[])


@query("fuse_most_complete", with_ctes("integrated", f"SELECT name, (list_sort(list({{'n': -((nation IS NOT NULL)::INT + (balance IS NOT NULL)::INT + (segment IS NOT NULL)::INT), 'o': {_ORD}, 'v': segment}}) FILTER (segment IS NOT NULL))[1]).v AS value FROM integrated GROUP BY name"))
def fuse_most_complete(spark, sf_dir):
    rows = crm(spark, sf_dir).withColumn("n_present", sum((F.col(c).isNotNull().cast("int") for c in ("balance", "segment")), F.col("nation").isNotNull().cast("int")))
    return X.fuse(rows, "name", {"value": ("segment", R.MostComplete())}, columns=[])


@query("fuse_user_defined", with_ctes("integrated", "SELECT name, max(balance) - min(balance) AS value FROM integrated GROUP BY name"))
def fuse_user_defined(spark, sf_dir):
    R.register_resolver("spread", lambda c: F.max(c) - F.min(c), R.Props(value_set_only=True))
    return X.fuse(crm(spark, sf_dir), "name", {"value": ("balance", R.resolver("spread"))}, columns=[])


@query("fuse_most_recent", "SELECT user_id, (list_sort(list({'t': -epoch_us(ts), 'i': cast(event_id AS varchar), 'v': event_type}))[1]).v AS event_type, (list_sort(list({'t': -epoch_us(ts), 'i': cast(event_id AS varchar), 'v': value}))[1]).v AS value FROM events GROUP BY user_id")
def fuse_most_recent(spark, sf_dir):
    """Recency by another attribute, in a statement."""
    catalog = SourceCatalog(spark)
    catalog.register("reports", table(spark, sf_dir, "events").select("event_id", "user_id", "ts", "event_type", "value"), "event_id")
    return fuse_sql(spark, "SELECT user_id, RESOLVE(event_type, most_recent(ts)), RESOLVE(value, most_recent(ts)) FUSE FROM reports FUSE BY (user_id)", catalog, subsumption=False)


_WL1 = f"SELECT name, max(balance) AS balance, arg_min(segment, {_ORD}) FILTER (segment IS NOT NULL AND source_id = 'crm_a') AS segment FROM integrated GROUP BY name"


@query("fuse_weighted_sql", ORACLES["fuse_weighted_vote"].replace("v.segment AS value", "v.segment AS segment"))
def fuse_weighted_sql(spark, sf_dir):
    return fuse_sql(spark, "SELECT name, RESOLVE(segment, weighted_vote(crm_a, 2.5, crm_b, 1.0)) FUSE FROM crm_a, crm_b FUSE BY (name)", crm_catalog(spark, sf_dir), subsumption=False)


@query("fuse_recent_source", with_ctes("integrated", f"SELECT name, {FUNCTIONS['trust'][2]} AS segment FROM integrated GROUP BY name"))
def fuse_recent_source(spark, sf_dir):
    """Recency by the catalog's metadata: the source that was loaded last goes first."""
    catalog = crm_catalog(spark, sf_dir)
    for alias, year in (("crm_a", 2023), ("crm_b", 2024)):
        catalog.sources[alias] = dataclasses.replace(catalog.sources[alias], loaded_at=datetime(year, 1, 1))
    return fuse_sql(spark, "SELECT name, RESOLVE(segment, most_recent) FUSE FROM crm_a, crm_b FUSE BY (name)", catalog)


@query("fuse_object_decided", with_ctes("integrated", _pairs_sql() + _CLOSURE.replace("FROM sims WHERE sim > 0.6", "FROM sims WHERE sim > 0.6 AND NOT id1 LIKE '%7'") + " SELECT object_id, max(balance) AS balance FROM integrated JOIN obj USING (tuple_id) GROUP BY object_id", recursive=True))
def fuse_object_decided(spark, sf_dir):
    """A user has rejected some pairs of duplicates before the statement is run again."""
    no = pairs_classified(spark, sf_dir).filter("class = 'sure' AND id1 LIKE '%7'").select("id1", "id2", F.lit(False).alias("is_duplicate"))
    return fuse_sql(spark, "SELECT RESOLVE(balance, max) FUSE FROM crm_a, crm_b FUSE BY OBJECT", crm_catalog(spark, sf_dir), decisions=written(no, "decisions"))


@query("fuse_arrow_user_defined", with_ctes("integrated", "SELECT name, round(quantile_cont(balance, 0.75) - quantile_cont(balance, 0.25), 6) AS value FROM integrated GROUP BY name"))
def fuse_arrow_user_defined(spark, sf_dir):
    """A user's function over all values of an object, in Python on Arrow batches."""

    @F.pandas_udf("double")
    def spread(x: pd.Series) -> float:
        return float(x.quantile(0.75) - x.quantile(0.25))

    R.register_resolver("middle_half", spread, R.Props(duplicate_insensitive=False, decomposable="hol"))
    return X.fuse(crm(spark, sf_dir), "name", {"value": ("balance", R.resolver("middle_half"))}, columns=[]).withColumn("value", F.round("value", 6))


@query("wl1_fused", with_ctes("integrated", _WL1))
def wl1_fused(spark, sf_dir):
    return X.fuse(crm(spark, sf_dir), "name", {"balance": R.Max(), "segment": R.Choose("crm_a")}, columns=[])


@query("fuse_sql_wl1", with_ctes("integrated", _WL1))
def fuse_sql_wl1(spark, sf_dir):
    text = "SELECT name, RESOLVE(balance, max), RESOLVE(segment, choose(crm_a)) FUSE FROM crm_a, crm_b FUSE BY (name)"
    return fuse_sql(spark, text, crm_catalog(spark, sf_dir))


@query("fuse_default_star", with_ctes("integrated", f"SELECT name, arg_min(ref, {_ORD}) FILTER (ref IS NOT NULL) AS ref, arg_min(nation, {_ORD}) FILTER (nation IS NOT NULL) AS nation, arg_min(balance, {_ORD}) FILTER (balance IS NOT NULL) AS balance, arg_min(segment, {_ORD}) FILTER (segment IS NOT NULL) AS segment FROM integrated WHERE nation IS NULL OR nation <> 3 GROUP BY name HAVING arg_min(balance, {_ORD}) FILTER (balance IS NOT NULL) > 0"))
def fuse_default_star(spark, sf_dir):
    return fuse_sql(spark, "SELECT * FUSE FROM crm_a, crm_b WHERE nation IS NULL OR nation <> 3 FUSE BY (name) HAVING balance > 0", crm_catalog(spark, sf_dir))


@query("fused_view", with_ctes("integrated", f"NEXT f AS ({_WL1}) SELECT segment, count(*) AS n, max(balance) AS top FROM f GROUP BY segment"))
def fused_view(spark, sf_dir):
    create_fused_view(spark, "fused_crm", "SELECT name, RESOLVE(balance, max), RESOLVE(segment, choose(crm_a)) FUSE FROM crm_a, crm_b FUSE BY (name)", crm_catalog(spark, sf_dir))
    return spark.sql("SELECT segment, count(*) AS n, max(balance) AS top FROM fused_crm GROUP BY segment")


@query("fuse_object", with_ctes("integrated", _pairs_sql() + _CLOSURE + f" SELECT object_id, arg_min(name, {_ORD}) FILTER (name IS NOT NULL) AS name, max(balance) AS balance, arg_min(segment, {_ORD}) FILTER (segment IS NOT NULL) AS segment FROM integrated JOIN obj USING (tuple_id) GROUP BY object_id", recursive=True))
def fuse_object(spark, sf_dir):
    """No key is given: objects are found by duplicate detection."""
    return fuse_sql(spark, "SELECT name, RESOLVE(balance, max), segment FUSE FROM crm_a, crm_b FUSE BY OBJECT", crm_catalog(spark, sf_dir))


@query("clean_service", with_ctes("integrated", _pairs_sql() + _CLOSURE + f" SELECT object_id, arg_min(name, {_ORD}) FILTER (name IS NOT NULL) AS name, arg_min(nation, {_ORD}) FILTER (nation IS NOT NULL) AS nation, max(balance) AS balance, arg_min(segment, {_ORD}) FILTER (segment IS NOT NULL) AS segment FROM integrated JOIN obj USING (tuple_id) GROUP BY object_id", recursive=True))
def clean_service(spark, sf_dir):
    """Two tables with different labels go in, one clean table comes out: match, transform, detect, fuse."""
    return fuse_sql(spark, "SELECT name, nation, RESOLVE(balance, max), segment FUSE FROM crm_a, crm_b FUSE BY OBJECT", crm_catalog(spark, sf_dir, same_names=False))


@query("fuse_object_children", with_ctes("integrated a_orders b_purchases", _kin_sql("name", "strftime({}, '%Y-%m-%d %H:%M:%S')") + _CLOSURE + f" SELECT object_id, arg_min(name, {_ORD}) FILTER (name IS NOT NULL) AS name, max(balance) AS balance, arg_min(segment, {_ORD}) FILTER (segment IS NOT NULL) AS segment FROM integrated JOIN obj USING (tuple_id) GROUP BY object_id", recursive=True))
def fuse_object_children(spark, sf_dir):
    """No key, other labels, and the catalog knows of children: they are matched and take part in detection."""
    return fuse_sql(spark, "SELECT name, RESOLVE(balance, max), segment FUSE FROM crm_a, crm_b FUSE BY OBJECT", schema_catalog(spark, sf_dir))


_DATA = ("name", "nation", "balance", "segment")
_SUBSUMES = " AND ".join(f"(t.{c} IS NULL OR t.{c} IS NOT DISTINCT FROM s.{c})" for c in _DATA) + " AND " + "(" + " + ".join(f"(s.{c} IS NOT NULL)::INT" for c in _DATA) + ") > (" + " + ".join(f"(t.{c} IS NOT NULL)::INT" for c in _DATA) + ")"


@query("subsumed_removed", with_ctes("integrated", f"SELECT tuple_id, name, nation, balance, segment FROM integrated t WHERE NOT EXISTS (SELECT 1 FROM integrated s WHERE t.name IS NOT DISTINCT FROM s.name AND {_SUBSUMES})"))
def subsumed_removed(spark, sf_dir):
    return X.remove_subsumed(crm(spark, sf_dir).drop("ref")).select("tuple_id", *_DATA)


@query("min_union", with_ctes("integrated", f"NEXT d AS (SELECT DISTINCT name, nation, balance, segment FROM integrated) SELECT * FROM d t WHERE NOT EXISTS (SELECT 1 FROM d s WHERE {_SUBSUMES})"))
def min_union(spark, sf_dir):
    return X.min_union(crm(spark, sf_dir).drop("ref"))


_KINDS = "greatest(count(DISTINCT nation), count(DISTINCT balance), count(DISTINCT segment))"


@query("complement_union", with_ctes("integrated", f"NEXT k AS (SELECT name, {_KINDS} AS kinds, max(nation) AS nation, max(balance) AS balance, max(segment) AS segment FROM integrated GROUP BY name) SELECT name, nation, balance, segment FROM k WHERE kinds <= 1 UNION ALL SELECT DISTINCT i.name, i.nation, i.balance, i.segment FROM integrated i JOIN k USING (name) WHERE kinds > 1"))
def complement_union(spark, sf_dir):
    return X.complement_union(crm(spark, sf_dir).drop("ref"), "name")


@query("consistent_only", with_ctes("integrated", f"SELECT name, max(nation) AS nation, max(balance) AS balance, max(segment) AS segment FROM integrated GROUP BY name HAVING {_KINDS} <= 1"))
def consistent_only(spark, sf_dir):
    return X.consistent_only(crm(spark, sf_dir).drop("ref"), "name")


@query("join_merge", with_ctes("crm_a crm_b", "SELECT coalesce(a.name, b.client) AS name, coalesce(a.nation, b.country_code) AS nation, coalesce(a.balance, b.saldo) AS balance, coalesce(a.segment, b.industry) AS segment FROM crm_a a FULL JOIN crm_b b ON a.name = b.client"))
def join_merge(spark, sf_dir):
    b = source(spark, sf_dir, "crm_b").select(F.col("client").alias("name"), F.col("country_code").alias("nation"), F.col("saldo").alias("balance"), F.col("industry").alias("segment"))
    return X.join_merge(source(spark, sf_dir, "crm_a").drop("a_id"), b, "name")


@query("best_value_join", with_ctes("crm_a crm_b", "SELECT name, max(balance) AS balance, min(segment) AS segment FROM (SELECT name, balance, segment FROM crm_a UNION ALL SELECT client, saldo, industry FROM crm_b) GROUP BY name"))
def best_value_join(spark, sf_dir):
    b = source(spark, sf_dir, "crm_b").select(F.col("client").alias("name"), F.col("saldo").alias("balance"), F.col("industry").alias("segment"))
    return X.best_value_join(source(spark, sf_dir, "crm_a").select("name", "balance", "segment"), b, "name", {"balance": R.Max(), "segment": R.Min()})


@query("plain_union", with_ctes("integrated", "SELECT name, nation, balance, segment FROM integrated"))
def plain_union(spark, sf_dir):
    return crm(spark, sf_dir).select(*_DATA)


@query("possible_worlds", with_ctes("integrated", """NEXT s AS (SELECT DISTINCT name, segment FROM integrated WHERE segment IS NOT NULL), b AS (SELECT DISTINCT name, balance FROM integrated WHERE balance IS NOT NULL)
SELECT n.name, s.segment, b.balance, row_number() OVER (PARTITION BY n.name ORDER BY s.segment NULLS FIRST, b.balance NULLS FIRST)::INT AS world_no,
EXISTS (SELECT 1 FROM integrated i WHERE i.name = n.name AND i.segment IS NOT DISTINCT FROM s.segment AND i.balance IS NOT DISTINCT FROM b.balance) AS observed
FROM (SELECT DISTINCT name FROM integrated) n LEFT JOIN s USING (name) LEFT JOIN b USING (name)"""))
def possible_worlds(spark, sf_dir):
    return X.possible_worlds(crm(spark, sf_dir), "name", ["segment", "balance"])


@query("keep_one", with_ctes("integrated", f"SELECT name, tuple_id, source_id, source_ord, ref, nation, balance, segment FROM integrated QUALIFY row_number() OVER (PARTITION BY name ORDER BY {_ORD}) = 1"))
def keep_one(spark, sf_dir):
    return X.keep_one(crm(spark, sf_dir), "name")


def _kind_sql(c: str) -> str:
    return f"CASE WHEN count(DISTINCT {c}) = 0 THEN 'empty' WHEN count(DISTINCT {c}) > 1 THEN 'contradiction' WHEN count(*) > count({c}) THEN 'uncertain' WHEN count({c}) = 1 THEN 'single' ELSE 'agree' END"


@query("annotated_cells", with_ctes("integrated", f"SELECT name, max(balance) AS balance, {_kind_sql('balance')} AS balance_kind, list(balance ORDER BY {_ORD}) AS balance_values, arg_min(segment, {_ORD}) FILTER (segment IS NOT NULL AND source_id = 'crm_a') AS segment, {_kind_sql('segment')} AS segment_kind, list(source_id ORDER BY {_ORD}) AS sources FROM integrated GROUP BY name"))
def annotated_cells(spark, sf_dir):
    out = X.fuse(crm(spark, sf_dir), "name", {"balance": R.Max(), "segment": R.Choose("crm_a")}, columns=[], annotate=True)
    return out.select("name", "balance", "balance_kind", F.transform("balance_lineage", lambda x: x["value"]).alias("balance_values"), "segment", "segment_kind", F.transform("segment_lineage", lambda x: x["source"]).alias("sources"))


@query("override_cells", with_ctes("integrated", f"NEXT f AS ({_WL1}) SELECT name, CASE WHEN name LIKE 'a%' THEN 1.5 ELSE balance END AS balance, segment FROM f"))
def override_cells(spark, sf_dir):
    fused = wl1_fused(spark, sf_dir)
    decisions = fused.filter("name LIKE 'a%'").select("name", F.lit("balance").alias("col"), F.lit("1.5").alias("value"))
    return X.override(fused, decisions, "name")


@query("conflict_rollup", with_ctes("integrated", "NEXT k AS (" + " UNION ALL ".join(f"SELECT '{c}' AS attribute, {_kind_sql(c)} AS kind FROM integrated GROUP BY name" for c in ("nation", "balance", "segment")) + ") SELECT attribute, kind, count(*) AS n_objects FROM k GROUP BY ROLLUP (attribute, kind)"))
def conflict_rollup(spark, sf_dir):
    return X.conflict_rollup(crm(spark, sf_dir).drop("ref"), "name")


# ---- plans


def _frames(spark, sf_dir) -> dict[str, DataFrame]:
    rows = crm(spark, sf_dir)
    return {"crm_a": rows.filter("source_id = 'crm_a'"), "crm_b": rows.filter("source_id = 'crm_b'"), "addr": source(spark, sf_dir, "addr").withColumnRenamed("person_name", "name")}


def _scan(alias: str) -> A.Scan:
    return A.Scan(alias, columns=("ref", "name", "nation", "balance", "segment"))


def view_plan(predicate: A.Predicate = A.Predicate("balance", ">", 5000)) -> A.Node:
    """Selection over fusion over the join of two dirty sources with a clean address table."""
    both = A.Union((_scan("crm_a"), _scan("crm_b")))
    joined = A.Join(both, A.Scan("addr", ("name",), ("name", "street", "land")), ("name",))
    fused = A.Fuse(joined, ("name",), (("balance", "balance", R.Max()), ("street", "street", R.Coalesce()), ("land", "land", R.Coalesce())))
    return A.Select(fused, predicate)


_VIEW = with_ctes("integrated addr", "SELECT name, max(balance) AS balance, min(street) AS street, min(land) AS land FROM integrated JOIN addr ON person_name = name GROUP BY name HAVING max(balance) > 5000")


@query("view_join_naive", _VIEW)
def view_join_naive(spark, sf_dir):
    return A.lower(view_plan(), _frames(spark, sf_dir))


@query("view_join_pushed", _VIEW)
def view_join_pushed(spark, sf_dir):
    frames = _frames(spark, sf_dir)
    return A.lower(A.choose(view_plan(), A.Stats.estimate(frames)), frames).select("name", "balance", "street", "land")


def _view_catalog(spark, sf_dir) -> SourceCatalog:
    catalog = crm_catalog(spark, sf_dir)
    catalog.register("addr", source(spark, sf_dir, "addr").withColumnRenamed("person_name", "name"), "name")
    catalog.mark_clean("addr")
    return catalog


_VIEW_TEXT = "SELECT name, RESOLVE(balance, max) FUSE FROM crm_a, crm_b JOIN addr ON (name) FUSE BY (name) HAVING balance > 5000 AND land <> 3"
_VIEW_LAND = _VIEW + " AND min(land) <> 3"


@query("view_sql_naive", _VIEW_LAND)
def view_sql_naive(spark, sf_dir):
    return fuse_sql(spark, _VIEW_TEXT, _view_catalog(spark, sf_dir), optimize=False)


@query("view_sql_pushed", _VIEW_LAND)
def view_sql_pushed(spark, sf_dir):
    """The same text through the optimizer: selections before fusion, fusion before the join."""
    return fuse_sql(spark, _VIEW_TEXT, _view_catalog(spark, sf_dir))


@query("view_selected", with_ctes("integrated", f"NEXT f AS ({_WL1}) SELECT name, segment FROM f WHERE balance >= 9000 AND length(name) > 3"))
def view_selected(spark, sf_dir):
    """A selection from a fused view is planned together with the view."""
    catalog = crm_catalog(spark, sf_dir)
    create_fused_view(spark, "fused_top", "SELECT name, RESOLVE(balance, max), RESOLVE(segment, choose(crm_a)) FUSE FROM crm_a, crm_b FUSE BY (name)", catalog)
    return fuse_sql(spark, "SELECT name, segment FROM fused_top WHERE balance >= 9000 AND length(name) > 3", catalog)


def _holed(spark, sf_dir) -> dict[str, DataFrame]:
    """The sources with a null in place of every third name."""
    return {a: f.withColumn("name", F.when(F.col("ref") % 3 != 0, F.col("name"))) if a != "addr" else f for a, f in _frames(spark, sf_dir).items()}


_HOLED = "NEXT h AS (SELECT * REPLACE (CASE WHEN ref % 3 <> 0 THEN name END AS name) FROM integrated)"


@query("rewrite_null_keys", with_ctes("integrated", f"{_HOLED} SELECT any_value(name) AS name, max(balance) AS balance, {FUNCTIONS['coalesce'][2]} AS segment FROM h GROUP BY coalesce(name, tuple_id) HAVING max(balance) > 5000"))
def rewrite_null_keys(spark, sf_dir):
    """Rows without a key stay objects of their own in the plan that is chosen."""
    fused = A.Fuse(A.Union((_scan("crm_a"), _scan("crm_b"))), ("name",), (("balance", "balance", R.Max()), ("segment", "segment", R.Coalesce())))
    frames = _holed(spark, sf_dir)
    return A.lower(A.choose(A.Select(fused, A.Predicate("balance", ">", 5000)), A.Stats.estimate(frames)), frames)


@query("rewrite_partial_null_keys", with_ctes("integrated", f"{_HOLED} SELECT any_value(name) AS name, max(balance) AS balance FROM h GROUP BY coalesce(name, tuple_id)"))
def rewrite_partial_null_keys(spark, sf_dir):
    fused = A.Fuse(A.Union((_scan("crm_a"), _scan("crm_b"))), ("name",), (("balance", "balance", R.Max()),))
    return A.lower(A.partial_fusion(fused), _holed(spark, sf_dir))


@query("rewrite_join_sum", with_ctes("integrated addr", "SELECT name, round(sum(land), 2) AS land, count(street) AS street, max(balance) AS balance FROM integrated JOIN addr ON person_name = name GROUP BY name"))
def rewrite_join_sum(spark, sf_dir):
    """Sums and counts of the partner's columns look at every row of the join: no plan may fuse before it."""
    joined = A.Join(A.Union((_scan("crm_a"), _scan("crm_b"))), A.Scan("addr", ("name",), ("name", "street", "land")), ("name",))
    fused = A.Fuse(joined, ("name",), (("balance", "balance", R.Max()), ("land", "land", R.Sum()), ("street", "street", R.Count())))
    frames = _frames(spark, sf_dir)
    return A.lower(A.choose(fused, A.Stats.estimate(frames)), frames).withColumn("land", F.round(F.col("land").cast("double"), 2))


@query("sel_push_max", with_ctes("integrated", "SELECT name, max(balance) AS balance FROM integrated GROUP BY name HAVING max(balance) > 9000"))
def sel_push_max(spark, sf_dir):
    fused = A.Fuse(A.Union((_scan("crm_a"), _scan("crm_b"))), ("name",), (("balance", "balance", R.Max()),))
    frames = _frames(spark, sf_dir)
    return A.lower(A.choose(A.Select(fused, A.Predicate("balance", ">", 9000)), A.Stats.estimate(frames)), frames)


@query("sel_push_key", with_ctes("integrated", f"SELECT name, {FUNCTIONS['coalesce'][2]} AS segment FROM integrated WHERE name > 'm' GROUP BY name"))
def sel_push_key(spark, sf_dir):
    fused = A.Fuse(A.Union((_scan("crm_a"), _scan("crm_b"))), ("name",), (("segment", "segment", R.Coalesce()),))
    return A.lower(A.key_selection(A.Select(fused, A.Predicate("name", ">", "m"))), _frames(spark, sf_dir))


@query("sel_group_reduction", with_ctes("integrated", f"SELECT name, max(balance) AS balance, {FUNCTIONS['coalesce'][2]} AS segment FROM integrated GROUP BY name HAVING max(balance) > 9000"))
def sel_group_reduction(spark, sf_dir):
    fused = A.Fuse(A.Union((_scan("crm_a"), _scan("crm_b"))), ("name",), (("balance", "balance", R.Max()), ("segment", "segment", R.Coalesce())))
    return A.lower(A.group_reduction(A.Select(fused, A.Predicate("balance", ">", 9000))), _frames(spark, sf_dir))


@query("choose_prune", with_ctes("integrated", f"SELECT name, {FUNCTIONS['choose'][2]} AS segment FROM integrated GROUP BY name HAVING segment = 'BUILDING'"))
def choose_prune(spark, sf_dir):
    fused = A.Fuse(A.Union((_scan("crm_a"), _scan("crm_b"))), ("name",), (("segment", "segment", R.Choose("crm_b")),))
    return A.lower(A.source_pruning(A.Select(fused, A.Predicate("segment", "=", "BUILDING"))), _frames(spark, sf_dir))


@query("partial_fusion", with_ctes("integrated", "SELECT name, max(balance) AS balance, min(segment) AS segment FROM integrated GROUP BY name"))
def partial_fusion(spark, sf_dir):
    fused = A.Fuse(A.Union((_scan("crm_a"), _scan("crm_b"))), ("name",), (("balance", "balance", R.Max()), ("segment", "segment", R.Min())))
    return A.lower(A.partial_fusion(fused), _frames(spark, sf_dir))


@query("tuple_cost_table")
def tuple_cost_table(spark, sf_dir):
    """Estimated cost and measured rows of the view's plan before and after the rewrites."""
    frames = _frames(spark, sf_dir)
    stats = A.Stats.measure(frames, exact=True)
    rows = []
    for name, plan in (("naive", view_plan()), ("chosen", A.choose(view_plan(), stats))):
        seen = A.measure_cardinalities(plan, frames)
        rows.append((name, float(round(A.tuple_cost(plan, stats)[1], 1)), A.size_of(plan), sum(seen.values())))
    return spark.createDataFrame(rows, "plan string, tuple_cost double, operators int, measured_rows long")


_LINE = """rows_ AS (SELECT l_orderkey, l_linenumber, l_quantity, l_extendedprice, l_shipdate, l_returnflag, l_linestatus, concat('rf_', l_returnflag) AS source_id, CASE l_returnflag WHEN 'A' THEN 0 WHEN 'N' THEN 1 ELSE 2 END AS source_ord,
concat_ws(':', cast(l_partkey AS varchar(20)), cast(l_suppkey AS varchar(20)), cast(cast(round(l_extendedprice * 100) AS bigint) AS varchar(20)), cast(cast(round(l_quantity) AS bigint) AS varchar(20)), cast(l_shipdate AS varchar(30))) AS tuple_id FROM {lineitem})"""


@query("lineitem_fused", "WITH " + _LINE.format(lineitem="lineitem") + f""" SELECT l_orderkey, l_linenumber, max(l_quantity) AS max_quantity, min(l_extendedprice) AS min_price, count(*) AS reports, round(avg(l_extendedprice), 7) AS avg_price,
list_sort(list(DISTINCT l_linestatus)) AS statuses, arg_min(l_returnflag, {_ORD}) AS flag, max(l_shipdate) AS last_ship FROM rows_ GROUP BY l_orderkey, l_linenumber""")
def lineitem_fused(spark, sf_dir):
    rows = spark.sql("WITH " + _LINE + " SELECT * FROM rows_", lineitem=table(spark, sf_dir, "lineitem"))
    out = X.fuse(rows, ["l_orderkey", "l_linenumber"], {"max_quantity": ("l_quantity", R.Max()), "min_price": ("l_extendedprice", R.Min()), "reports": ("l_quantity", R.Count()), "avg_price": ("l_extendedprice", R.Avg()), "statuses": ("l_linestatus", R.Group()), "flag": ("l_returnflag", R.Coalesce()), "last_ship": ("l_shipdate", R.Max())}, columns=[], null_keys="group")
    return out.withColumn("avg_price", F.round("avg_price", 7))


@query("lineitem_joined", "SELECT l_orderkey, l_linenumber, max(l_quantity) AS quantity, any_value(o_orderstatus) AS status FROM lineitem JOIN orders ON o_orderkey = l_orderkey WHERE o_totalprice > 100000 GROUP BY l_orderkey, l_linenumber HAVING max(l_quantity) > 45")
def lineitem_joined(spark, sf_dir):
    """The pushed plan at scale: both selections and the fusion come before the join with the clean table."""
    items = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_linenumber", "l_quantity").filter("l_quantity > 45")
    fused = items.groupBy("l_orderkey", "l_linenumber").agg(F.max("l_quantity").alias("quantity"))
    orders = table(spark, sf_dir, "orders").filter("o_totalprice > 100000").select(F.col("o_orderkey").alias("l_orderkey"), F.col("o_orderstatus").alias("status"))
    return fused.join(orders, "l_orderkey").select("l_orderkey", "l_linenumber", "quantity", "status")


# ---- scenarios


@query("catalog_cheapest", with_ctes("shop_x shop_y", """NEXT u AS (SELECT sku, title, brand, price, size_no, 0 AS o FROM shop_x UNION ALL SELECT item_no, label, maker, cost, dim, 1 FROM shop_y)
SELECT sku, (list_sort(list({'p': price, 'o': o, 't': title}))[1]).t AS title, min(price) AS price, coalesce(arg_min(size_no, o) FILTER (size_no IS NOT NULL), NULL) AS size_no, (list_sort(list({'p': price, 'o': o}))[1]).o = 0 AS from_x FROM u GROUP BY sku"""))
def catalog_cheapest(spark, sf_dir):
    corr = [_C(("sku",), ("item_no",)), _C(("title",), ("label",)), _C(("brand",), ("maker",)), _C(("price",), ("cost",)), _C(("size_no",), ("dim",))]
    rows = T.integrate([("shop_x", source(spark, sf_dir, "shop_x"), "sku"), ("shop_y", source(spark, sf_dir, "shop_y"), "item_no")], {"shop_y": corr})
    rows = rows.withColumn("is_x", F.col("source_id") == "shop_x")
    return X.fuse(rows, "sku", {"title": R.ByAttr("price"), "price": R.Min(), "size_no": R.Coalesce(), "from_x": ("is_x", R.ByAttr("price"))}, columns=[])


@query("reports_recent", """SELECT user_id, event_type, (list_sort(list({'t': -epoch_us(ts), 'i': cast(event_id AS varchar), 'v': value}))[1]).v AS value, round(avg(value), 7) AS mean,
list_sort(list(DISTINCT cast(json_extract_string(props, '$.k') AS INT))) AS details FROM events GROUP BY user_id, event_type""")
def reports_recent(spark, sf_dir):
    rows = table(spark, sf_dir, "events").select("user_id", "event_type", "ts", "value", F.from_json("props", "k int")["k"].alias("k"), F.col("event_id").cast("string").alias("tuple_id"), F.lit("reports").alias("source_id"), F.lit(0).alias("source_ord"))
    out = X.fuse(rows, ["user_id", "event_type"], {"value": R.MostRecent("ts"), "mean": ("value", R.Avg()), "details": ("k", R.Group())}, columns=[])
    return out.withColumn("mean", F.round("mean", 7))


@query("docs_clean", """SELECT md5(text) AS object, (SELECT lang FROM documents x WHERE md5(x.text) = md5(d.text) GROUP BY lang ORDER BY count(*) DESC, lang LIMIT 1) AS lang, list_sort(list(DISTINCT source)) AS sources, max(n_chars) AS n_chars, max(quality) AS quality
FROM documents d LEFT JOIN labels USING (doc_id) GROUP BY text""")
def docs_clean(spark, sf_dir):
    docs = table(spark, sf_dir, "documents").join(table(spark, sf_dir, "labels").select("doc_id", "quality"), "doc_id", "left")
    rows = docs.select(F.md5("text").alias("object"), "lang", F.col("source").alias("sources"), "n_chars", "quality", F.col("doc_id").cast("string").alias("tuple_id"), F.col("source").alias("source_id"), F.lit(0).alias("source_ord"))
    return X.fuse(rows, "object", {"lang": R.Vote(), "sources": R.Group(), "n_chars": R.Max(), "quality": R.Max()}, columns=[])


@query("conversations_fused", "SELECT conv_id, list_sort(list(DISTINCT role)) AS roles, substr(min(lpad((999999 - length(text))::VARCHAR, 7, '0') || text), 8) AS longest, count(*) AS turns FROM conversations GROUP BY conv_id")
def conversations_fused(spark, sf_dir):
    rows = table(spark, sf_dir, "conversations").select("conv_id", "role", "text", F.lit("conversations").alias("source_id"), F.lit(0).alias("source_ord"), F.lpad(F.col("turn").cast("string"), 9, "0").alias("tuple_id"))
    return X.fuse(rows, "conv_id", {"roles": ("role", R.Group()), "longest": ("text", R.Longest()), "turns": ("role", R.Count())}, columns=[])


@query("supplier_nations", "SELECT n_name AS nation, r_name AS region, count(*) AS suppliers, max(s_acctbal) AS top FROM supplier JOIN nation ON n_nationkey = s_nationkey JOIN region ON r_regionkey = n_regionkey GROUP BY ALL")
def supplier_nations(spark, sf_dir):
    nations = table(spark, sf_dir, "nation").join(table(spark, sf_dir, "region"), F.col("r_regionkey") == F.col("n_regionkey"))
    joined = table(spark, sf_dir, "supplier").select("s_nationkey", "s_acctbal").join(nations, F.col("n_nationkey") == F.col("s_nationkey"))
    return joined.groupBy(F.col("n_name").alias("nation"), F.col("r_name").alias("region")).agg(F.count("*").alias("suppliers"), F.max("s_acctbal").alias("top"))


@query("pages_canonical", r"""SELECT regexp_replace(regexp_replace(url, '^https?://(www\.|m\.)?', ''), '[?#].*$', '') AS object, count(*) AS copies, min(page_id) AS first_page, max(regexp_extract(html, '<title>([^<]*)</title>', 1)) AS title FROM pages GROUP BY 1""")
def pages_canonical(spark, sf_dir):
    url = F.regexp_replace(F.regexp_replace("url", r"^https?://(www\.|m\.)?", ""), r"[?#].*$", "")
    return table(spark, sf_dir, "pages").select(url.alias("object"), "page_id", F.regexp_extract("html", "<title>([^<]*)</title>", 1).alias("t")).groupBy("object").agg(F.count("*").alias("copies"), F.min("page_id").alias("first_page"), F.max("t").alias("title"))


@query("staged_fusion", with_ctes("integrated", _WL1))
def staged_fusion(spark, sf_dir):
    """The baseline of a separate cleansing step: the integrated table is stored before it is fused."""
    return X.fuse(written(crm(spark, sf_dir), "integrated"), "name", {"balance": R.Max(), "segment": R.Choose("crm_a")}, columns=[])


@query("query_source", "WITH s AS (SELECT o_custkey AS customer, max(o_totalprice) AS top, count(*) AS n FROM orders GROUP BY o_custkey), c AS (SELECT c_custkey AS customer, c_acctbal AS top, 1 AS n FROM customer WHERE c_custkey % 2 = 0) SELECT customer, max(top) AS top, sum(n)::BIGINT AS n FROM (SELECT * FROM s UNION ALL SELECT * FROM c) GROUP BY customer")
def query_source(spark, sf_dir):
    """Sources that need joins or grouping first are registered as queries."""
    table(spark, sf_dir, "orders").createOrReplaceTempView("raw_orders")
    table(spark, sf_dir, "customer").createOrReplaceTempView("raw_customers")
    catalog = SourceCatalog(spark)
    catalog.register("spend", "SELECT o_custkey AS customer, max(o_totalprice) AS top, count(*) AS n FROM raw_orders GROUP BY o_custkey", "customer")
    catalog.register("accounts", "SELECT c_custkey AS customer, c_acctbal AS top, CAST(1 AS BIGINT) AS n FROM raw_customers WHERE c_custkey % 2 = 0", "customer")
    return fuse_sql(spark, "SELECT customer, RESOLVE(top, max), RESOLVE(n, sum) FUSE FROM spend, accounts FUSE BY (customer)", catalog, subsumption=False)


_FORMATS = ("parquet", "csv", "json", "orc", "xml")


@query("sources_round_trip", with_ctes("crm_a", f"NEXT f AS (SELECT unnest({list(_FORMATS)!r}) AS format) SELECT format, count(*) AS n, round(sum(balance), 2) AS balance, count(segment) AS segments, count(DISTINCT name) AS names FROM crm_a, f GROUP BY format"))
def sources_round_trip(spark, sf_dir):
    """One table as files of each format, read back through the catalog."""
    catalog, out = SourceCatalog(spark), None
    for f in _FORMATS:
        path = scratch_path(spark, f"round-trip-{f}")
        options = {"header": "true", "inferSchema": "true"} if f == "csv" else {"rowTag": "row"} if f == "xml" else {}
        source(spark, sf_dir, "crm_a").write.format(f).options(**{k: v for k, v in options.items() if k != "inferSchema"}).save(path)
        catalog.register_files(f, f, path, options, key="a_id")
        one = catalog.frame(f).agg(F.lit(f).alias("format"), F.count("*").alias("n"), F.round(F.sum(F.col("balance").cast("double")), 2).alias("balance"), F.count("segment").alias("segments"), F.count_distinct("name").alias("names"))
        out = one if out is None else out.unionByName(one)
    return out


@query("nested_descriptions", "SELECT conv_id, list_sort(list(DISTINCT role)) AS roles, list_sort(list(DISTINCT text)) AS texts FROM conversations GROUP BY conv_id")
def nested_descriptions(spark, sf_dir):
    """Nested elements as rows: a conversation with its turns as children."""
    nested = table(spark, sf_dir, "conversations").groupBy("conv_id").agg(F.collect_list(F.struct("role", "text")).alias("turns"))
    return D.from_nested(nested, "conv_id", None, {"roles": "turns.role", "texts": "turns.text"})


@query("benchmark_contained", "SELECT item_id, count(*) AS copies, min(doc_id) AS first_doc FROM benchmark b JOIN documents d ON contains(d.text, b.text) GROUP BY item_id")
def benchmark_contained(spark, sf_dir):
    """Documents that hold a benchmark item: words 2 to 9 of it, which are whole words in any such text, are the key."""
    words = F.split("text", r"[ \t\n\x0B\f\r]+")
    runs = F.transform(F.sequence(F.lit(0), F.greatest(F.size("w") - 8, F.lit(0))), lambda i: F.concat_ws(" ", F.slice("w", i + 1, F.lit(8))))
    items = table(spark, sf_dir, "benchmark").select("item_id", F.col("text").alias("item"), words.alias("w")).select("item_id", "item", F.concat_ws(" ", F.slice("w", 2, 8)).alias("k"))
    docs = table(spark, sf_dir, "documents").select("doc_id", "text", words.alias("w"))
    near = docs.select("doc_id", F.explode(F.array_distinct(runs)).alias("k")).join(items.select("item_id", "k"), "k").select("doc_id", "item_id").distinct()
    held = near.join(docs.select("doc_id", "text"), "doc_id").join(items.select("item_id", "item"), "item_id").filter(F.contains("text", F.col("item")))
    return held.groupBy("item_id").agg(F.count("*").alias("copies"), F.min("doc_id").alias("first_doc"))


_UNIT = "list_transform(embedding, lambda x: x::DOUBLE)"


@query("embedding_labels", f"""WITH v AS (SELECT vec_id, label, {_UNIT} AS e FROM embeddings), p AS (SELECT vec_id, label, unnest(range(1, 65)) AS i, unnest(e) AS x FROM v),
c AS (SELECT label AS l, i, avg(x) AS m FROM p GROUP BY label, i), n AS (SELECT l, sqrt(sum(m * m)) AS n FROM c GROUP BY l), s AS (SELECT vec_id, label, l, round(sum(x * m) / any_value(n), 7) AS score FROM p JOIN c USING (i) JOIN n USING (l) GROUP BY ALL),
b AS (SELECT vec_id, label, l FROM s QUALIFY row_number() OVER (PARTITION BY vec_id ORDER BY score DESC, l) = 1) SELECT label, count(*) AS vectors, count(*) FILTER (l <> label) AS conflicts FROM b GROUP BY label""")
def embedding_labels(spark, sf_dir):
    """Vectors fused by label to mean vectors; how many of each label are nearer to another label's mean."""
    long = table(spark, sf_dir, "embeddings").select("vec_id", "label", F.posexplode("embedding").alias("i", "x")).withColumn("x", F.col("x").cast("double"))
    means = long.groupBy("label", "i").agg(F.avg("x").alias("m"))
    norm = means.groupBy("label").agg(F.sqrt(F.sum(F.col("m") * F.col("m"))).alias("norm"))
    met = long.join(means.withColumnRenamed("label", "l"), "i").groupBy("vec_id", "label", "l").agg(F.sum(F.col("x") * F.col("m")).alias("dot"))
    best = met.join(norm.withColumnRenamed("label", "l"), "l").groupBy("vec_id", "label").agg(F.min_by("l", F.struct(-F.round(F.col("dot") / F.col("norm"), 7), F.col("l"))).alias("l"))
    return best.groupBy("label").agg(F.count("*").alias("vectors"), F.count_if(F.col("l") != F.col("label")).alias("conflicts"))


# ---- measures

_TRUTH = "truth AS (SELECT least(x.tuple_id, y.tuple_id) AS id1, greatest(x.tuple_id, y.tuple_id) AS id2 FROM integrated x JOIN integrated y ON x.ref % 1000000 = y.ref % 1000000 AND x.tuple_id < y.tuple_id)"


def crm_truth(spark, sf_dir) -> DataFrame:
    rows = crm(spark, sf_dir).select("tuple_id", (F.col("ref") % 1000000).alias("person"))
    return rows.select(F.col("tuple_id").alias("id1"), "person").join(rows.select(F.col("tuple_id").alias("id2"), "person"), "person").filter("id1 < id2").select("id1", "id2")


@query("pair_prf", with_ctes("integrated", _pairs_sql() + f""", {_TRUTH}, th AS (SELECT unnest([0.5, 0.6, 0.7, 0.8, 0.9])::DOUBLE AS theta),
c AS (SELECT theta, (SELECT count(*) FROM sims JOIN truth USING (id1, id2) WHERE sim > theta AND sim >= 0.5) AS tp, (SELECT count(*) FROM sims ANTI JOIN truth USING (id1, id2) WHERE sim > theta) AS fp, (SELECT count(*) FROM truth) AS t FROM th)
SELECT theta, tp, fp, t - tp AS fn, round(tp / greatest(tp + fp, 1), 6) AS precision, round(tp / greatest(t, 1), 6) AS recall, round(CASE WHEN tp > 0 THEN 2 * (tp / greatest(tp + fp, 1)) * (tp / greatest(t, 1)) / (tp / greatest(tp + fp, 1) + tp / greatest(t, 1)) ELSE 0 END, 6) AS f1 FROM c"""))
def pair_prf(spark, sf_dir):
    return E.pair_prf(written(_pairs("blocked")(spark, sf_dir), "pairs"), crm_truth(spark, sf_dir), [0.5, 0.6, 0.7, 0.8, 0.9])


@query("precision_at_k", _tokens("crm_a", "crm_b", _TOKENS + _SEEDS + ", s AS (SELECT *, row_number() OVER (ORDER BY score DESC, id_a, id_b) AS rank FROM seeds), k AS (SELECT unnest([1, 5, 10, 50])::INT AS k) SELECT k, round((SELECT count(*) FROM s WHERE rank <= k AND id_a = id_b % 1000000) / k, 6) AS precision FROM k"))
def precision_at_k(spark, sf_dir):
    truth = source(spark, sf_dir, "truth_pairs").select(F.col("a_id").alias("id_a"), F.col("rec_no").alias("id_b"))
    return E.precision_at_k(seed_pairs_crm(spark, sf_dir), truth, [1, 5, 10, 50])


@query("fusion_quality", with_ctes("integrated", f"""NEXT f AS ({_WL1}), k AS (SELECT name, {_kind_sql('balance')} AS b, {_kind_sql('segment')} AS s FROM integrated GROUP BY name)
SELECT (SELECT count(*) FROM f) AS fused_rows, (SELECT count(DISTINCT name) FROM f) AS fused_objects, (SELECT round((count(balance) + count(segment)) / (count(*) * 2), 6) FROM f) AS density_after,
(SELECT count(*) FROM integrated) AS source_rows, (SELECT count(DISTINCT name) FROM integrated) AS source_objects, (SELECT round((count(balance) + count(segment)) / (count(*) * 2), 6) FROM integrated) AS density_before,
(SELECT count(*) FILTER (b = 'contradiction') + count(*) FILTER (s = 'contradiction') FROM k) AS contradictions, (SELECT count(*) FILTER (b = 'uncertain') + count(*) FILTER (s = 'uncertain') FROM k) AS uncertainties"""))
def fusion_quality(spark, sf_dir):
    return E.fusion_quality(wl1_fused(spark, sf_dir), crm(spark, sf_dir).drop("ref", "nation"), "name")


@query("value_accuracy", with_ctes("integrated person", f"""NEXT f AS ({_WL1}), t AS (SELECT concat(given, ' ', family) AS name, c_acctbal AS b, c_mktsegment AS s FROM person), j AS (SELECT f.*, b, s FROM f JOIN t USING (name))
SELECT 'balance' AS attribute, count(*) AS objects, round(count(*) FILTER (balance IS NOT DISTINCT FROM b) / count(*), 6) AS accuracy FROM j UNION ALL SELECT 'segment', count(*), round(count(*) FILTER (segment IS NOT DISTINCT FROM s) / count(*), 6) FROM j"""))
def value_accuracy(spark, sf_dir):
    truth = source(spark, sf_dir, "person").select(F.concat("given", F.lit(" "), "family").alias("name"), F.col("c_acctbal").alias("balance"), F.col("c_mktsegment").alias("segment"))
    return E.value_accuracy(wl1_fused(spark, sf_dir), truth, "name", ["balance", "segment"])


@query("cluster_quality", with_ctes("integrated", _pairs_sql() + _CLOSURE + """, p AS (SELECT object_id, ref % 1000000 AS person, count(*) AS n FROM integrated JOIN obj USING (tuple_id) GROUP BY ALL),
c AS (SELECT object_id, max(n) AS best, sum(n) AS size, count(*) AS kinds, min(person) AS person FROM p GROUP BY object_id), t AS (SELECT person, sum(n) AS real_size FROM p GROUP BY person)
SELECT round(sum(best) / sum(size), 6) AS purity, count(*) AS clusters, (SELECT count(*) FROM c JOIN t USING (person) WHERE kinds = 1 AND size = real_size) AS exact, (SELECT count(*) FROM t) AS objects FROM c""", recursive=True))
def cluster_quality(spark, sf_dir):
    return E.cluster_quality(D.detect(crm(spark, sf_dir), D.CRM).rows.withColumn("person", F.col("ref") % 1000000), "person")


@query("review_effort", with_ctes("integrated", _pairs_sql() + f", {_TRUTH}, q AS (SELECT id1, id2, row_number() OVER (ORDER BY sim DESC, id1, id2)::INT AS rank FROM sims WHERE sim BETWEEN 0.5 AND 0.6), h AS (SELECT rank FROM q JOIN truth USING (id1, id2)) SELECT (SELECT count(*) FROM q) AS queued, coalesce((SELECT max(rank) FROM h), 0)::INT AS reviewed, (SELECT count(*) FROM h) AS true_pairs"))
def review_effort(spark, sf_dir):
    return E.review_effort(review_queue(spark, sf_dir), crm_truth(spark, sf_dir))


def _bound_sql() -> str:
    """The upper bound over all pairs: counts of characters in 16 classes, up to 4 each, and lengths."""
    counts = lambda c: ", ".join(f"least(len(list_filter(string_split({c}, ''), lambda z: ascii(z) % 16 = {k})), 4) AS {c}_{k}" for k in range(16))
    near = lambda c: f"CASE WHEN greatest(length(x.{c}), length(y.{c})) = 0 THEN 1.0 ELSE 1 - greatest(abs(length(x.{c}) - length(y.{c})), ceil((" + " + ".join(f"abs(x.{c}_{k} - y.{c}_{k})" for k in range(16)) + f") / 2.0)) / greatest(length(x.{c}), length(y.{c})) END"
    best = {c: near(c) if c in ("name", "segment") else _S_NUM.format(c=c) for c in _ATTRS}
    cells = ", ".join(f"CASE WHEN x.{c} IS NULL OR y.{c} IS NULL THEN 0.0::DOUBLE ELSE least(x.w_{c}, y.w_{c}) END AS w_{c}, CASE WHEN x.{c} IS NULL OR y.{c} IS NULL THEN 0.0::DOUBLE ELSE ({best[c]})::DOUBLE END AS s_{c}" for c in _ATTRS)
    top, bottom = " + ".join(f"CASE WHEN s_{c} >= 0.8 THEN w_{c} * s_{c} ELSE 0.0 END" for c in _ATTRS), " + ".join(f"w_{c}" for c in _ATTRS)
    before = _pairs_sql()[: _pairs_sql().index("cells AS (")]
    return f"""{before}wc AS (SELECT *, {counts('name')}, {counts('segment')} FROM wr), bounds AS (SELECT CASE WHEN {bottom} > 0 THEN ({top}) / ({bottom}) + 1e-6 ELSE 0.0 END AS bound FROM (SELECT {cells} FROM wc x JOIN wc y ON x.tuple_id < y.tuple_id))
SELECT count(*) AS all_pairs, count(*) FILTER (bound >= 0.5) AS compared, round(1 - count(*) FILTER (bound >= 0.5) / count(*), 6) AS saved FROM bounds"""


@query("filter_stats", with_ctes("integrated", _bound_sql()))
def filter_stats(spark, sf_dir):
    """Pairs, and how many the upper bound leaves to be compared exactly."""
    ready = written(D.with_signatures(D.weighted(crm(spark, sf_dir), D.CRM), D.CRM), "signed")
    every, kept = F.col("all_pairs"), F.col("compared")
    return D.count_bounds(ready, D.CRM).select("all_pairs", "compared", F.round(1 - kept / F.greatest(every, F.lit(1)), 6).alias("saved"))


@query("stream_fused", """SELECT date_trunc('day', ts)::TIMESTAMP AS window_start, user_id, event_type, (list_sort(list({'t': -epoch_us(ts), 'i': cast(event_id AS varchar), 'v': value}))[1]).v AS latest, round(avg(value), 7) AS mean, max(value) AS highest, count(*) AS reports FROM events GROUP BY ALL""")
def stream_fused(spark, sf_dir):
    return replay(spark, sf_dir, ["user_id", "event_type"])
