"""The registered queries of the sampling engine and their SQL."""

from __future__ import annotations

from collections.abc import Callable
from decimal import Decimal

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .functions import statistics as S
from .model import label_regions, nodes_of, path_summary, tree_stats
from .operators import cluster, estimate, kernel, match, measure
from .operators.sample import SampleTree, budget_report, fraction_from_budget, group_size_stats, node_sample, plan_for, redraw, srswor, subtree_sample
from .plans.descent import Group, Plan
from .plans.pattern import parse_twig
from .sources import markup, relational
from .sources.relational import read

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLE: dict[str, str] = {}
SEED = 42

TREES = {
    "wide": relational.tree_wide, "market": relational.tree_market, "users": relational.tree_users, "talk": relational.tree_talk, "docs": relational.tree_docs, "vec": relational.tree_vec,
    "pages": markup.tree_pages, "pages_light": lambda s, d: markup.tree_pages(s, d, max_level=12),
}

# The trees again, in SQL: node_id, parent_id, tag, level, label_path, num.
_U = 10**15
_LINES = f"""li as (select 7 * {_U} + l_orderkey * 1000 + row_number() over (partition by l_orderkey order by l_linenumber, l_partkey, l_suppkey, l_shipdate, l_quantity, l_extendedprice) as node_id,
  6 * {_U} + l_orderkey as parent_id, 'line_' || l_returnflag as tag, l_quantity::double as num from lineitem)"""
WIDE = f"""with {_LINES},
t as (select 0::bigint as node_id, null::bigint as parent_id, 'shop' as tag, 0 as level, '/shop' as label_path, null::double as num
union all select 6 * {_U} + o_orderkey, 0, 'order', 1, '/shop/order', o_totalprice from orders
union all select node_id, parent_id, tag, 2, '/shop/order/' || tag, num from li
union all select 5 * {_U} + p_partkey, 0, 'part', 1, '/shop/part', p_retailprice from part
union all select 4 * {_U} + s_suppkey, 0, 'supplier', 1, '/shop/supplier', s_acctbal from supplier
union all select 3 * {_U} + c_custkey, 0, 'customer', 1, '/shop/customer', c_acctbal from customer)"""
MARKET = f"""with {_LINES},
t as (select 0::bigint as node_id, null::bigint as parent_id, 'world' as tag, 0 as level, '/world' as label_path, null::double as num
union all select {_U} + r_regionkey, 0, 'region', 1, '/world/region', null from region
union all select 2 * {_U} + n_nationkey, {_U} + n_regionkey, 'nation', 2, '/world/region/nation', null from nation
union all select 3 * {_U} + c_custkey, 2 * {_U} + c_nationkey, 'customer', 3, '/world/region/nation/customer', c_acctbal from customer
union all select 4 * {_U} + s_suppkey, 2 * {_U} + s_nationkey, 'supplier', 3, '/world/region/nation/supplier', s_acctbal from supplier
union all select 6 * {_U} + o_orderkey, 3 * {_U} + o_custkey, 'order', 4, '/world/region/nation/customer/order', o_totalprice from orders
union all select node_id, parent_id, tag, 5, '/world/region/nation/customer/order/' || tag, num from li)"""
USERS = f"""with t as (select 0::bigint as node_id, null::bigint as parent_id, 'log' as tag, 0 as level, '/log' as label_path, null::double as num
union all select distinct 8 * {_U} + user_id, 0, 'user', 1, '/log/user', null::double from events
union all select 9 * {_U} + event_id, 8 * {_U} + user_id, event_type, 2, '/log/user/' || event_type, value from events)"""
TALK = f"""with t as (select 0::bigint as node_id, null::bigint as parent_id, 'talks' as tag, 0 as level, '/talks' as label_path, null::double as num
union all select distinct 10 * {_U} + conv_id, 0, 'conversation', 1, '/talks/conversation', null::double from conversations
union all select 11 * {_U} + conv_id * 1000 + turn, 10 * {_U} + conv_id, role, 2, '/talks/conversation/' || role, null from conversations)"""
VEC = f"""with t as (select 0::bigint as node_id, null::bigint as parent_id, 'space' as tag, 0 as level, '/space' as label_path, null::double as num
union all select distinct 15 * {_U} + label, 0, 'cluster_' || label, 1, '/space/cluster_' || label, null::double from embeddings
union all select 14 * {_U} + vec_id, 15 * {_U} + label, 'vec', 2, '/space/cluster_' || label || '/vec', null from embeddings)"""
DOCS = f"""with x as (select doc_id, coalesce(lang, 'none') as a, coalesce(source, 'none') as b, text from documents),
l as (select doc_id, a, b, unnest(string_split(text, chr(10))) as line, unnest(range(len(string_split(text, chr(10))))) as i from x),
t as (select 'library' as tag, 0 as level, '/library' as label_path, 0 as rec, null::varchar as value, null::double as num, 1::bigint as n
union all select a, 1, '/library/' || a, 0, null, null, 1 from (select distinct a from x)
union all select b, 2, '/library/' || a || '/' || b, (a = b)::int, null, null, 1 from (select distinct a, b from x)
union all select 'doc', 3, '/library/' || a || '/' || b || '/doc', (a = b)::int, null, null, 1 from x
union all select 'line', 4, '/library/' || a || '/' || b || '/doc/line', (a = b)::int, null, len(line), 1 from l where line <> '')"""
# Markup: a walk over the tokens of all pages at once, with the open elements as lists.
_VOID = "('area', 'base', 'br', 'col', 'embed', 'hr', 'img', 'input', 'link', 'meta', 'source', 'track', 'wbr')"
_SHUT = "list_position(list_reverse(w.tags[3:]), case when k.x = '</>' then w.tags[-1] else k.name end)"
PAGES = rf"""with recursive html as (select page_id, regexp_replace(regexp_replace(coalesce(html, ''), '(?s)<!--.*?(?:-->|$)|<[!?][^>]*>', '', 'g'), '(?is)(<(?:script|style)\b[^>]*>).*?(?:</(?:script|style)\s*>|$)', '\1</>', 'g') as h from pages where page_id is not null),
raw as (select page_id, regexp_extract_all(h, '</?[A-Za-z_][\w:.-]*(?:"[^"]*"|''[^'']*''|[^>"''])*>|</>') as toks from html),
tok as (select page_id, i, toks[i] as x, toks[i] like '</%' as shut, lower(regexp_extract(toks[i], '^</?([A-Za-z_][\w:.-]*)', 1)) as name from (select page_id, toks, unnest(range(1, len(toks) + 1)) as i from raw)),
walk as (select page_id, 0::bigint as i, 0::bigint as place, ['site', 'page'] as tags, [-1, page_id * 1000000] as anc, null::varchar as name, null::varchar[] as own, null::bigint[] as chain from html
union all select w.page_id, k.i, w.place + (not k.shut)::int,
  case when k.shut and {_SHUT} > 0 then w.tags[: len(w.tags) - {_SHUT}] when k.shut or k.name in {_VOID} then w.tags else list_append(w.tags, k.name) end,
  case when k.shut and {_SHUT} > 0 then w.anc[: len(w.anc) - {_SHUT}] when k.shut or k.name in {_VOID} then w.anc else list_append(w.anc, w.page_id * 1000000 + w.place + 1) end,
  case when not k.shut then k.name end, case when not k.shut then list_append(w.tags, k.name) end, case when not k.shut then list_append(w.anc, w.page_id * 1000000 + w.place + 1) end
  from walk w join tok k on k.page_id = w.page_id and k.i = w.i + 1),
t as (select *, list_max([len(list_filter(own, lambda y: y = x)) for x in own]) - 1 as rec_level from (select chain[-1] as node_id, chain[-2] as parent_id, name as tag, len(own) - 1 as level, '/' || array_to_string(own, '/') as label_path, null::double as num, own, chain from walk where name is not null
union all select page_id * 1000000, -1, 'page', 1, '/site/page', null, ['site', 'page'], [-1, page_id * 1000000] from html union all select -1, null, 'site', 0, '/site', null, ['site'], [-1]))"""
PAGES_LIGHT = PAGES.replace("t as (select *, list_max", "deep as (select *, list_max") + ",\nt as (select * from deep where level <= 12)"
SQL_TREES = {"wide": WIDE, "market": MARKET, "users": USERS, "talk": TALK, "vec": VEC, "pages": PAGES, "pages_light": PAGES_LIGHT}
_RECURSION = "case when max(rec) = 0 then 'free' when max(rec) <= 2 then 'light' else 'substantial' end"


def tree(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return TREES[name](spark, sf_dir)


def query(name: str, sql: str | None = None):
    """Registers a function (spark, sf_dir) -> DataFrame, with its SQL if there is one."""

    def put(f):
        QUERIES[name] = f
        if sql is not None:
            ORACLE[name] = sql
        return f

    return put


# Trees


def _register_trees() -> None:
    for name in TREES:
        base = SQL_TREES.get(name)
        if name in ("pages", "pages_light"):
            query(f"tree_{name}", f"{base} select node_id, parent_id, tag, level::int as level, label_path, rec_level::int as rec_level from t")(lambda s, d, n=name: tree(s, d, n).select("node_id", "parent_id", "tag", "level", "label_path", "rec_level"))
        elif base:
            query(f"tree_{name}", f"{base} select node_id, parent_id, tag, level::int as level, label_path, num from t")(lambda s, d, n=name: tree(s, d, n).select("node_id", "parent_id", "tag", "level", "label_path", "num"))
        else:  # its ids are hashes of Spark's
            query(f"tree_{name}", f"{DOCS} select tag, level::int as level, label_path, rec::int as rec_level, num from t")(lambda s, d, n=name: tree(s, d, n).select("tag", "level", "label_path", "rec_level", "num"))
        if name == "docs":
            sql = """with x as (select coalesce(lang, 'none') as a, coalesce(source, 'none') as b, text from documents),
l as (select a, b, unnest(string_split(text, chr(10))) as line from x)
select '/library' as label_path, 0::int as level, 'library' as tag, 1::bigint as n
union all select '/library/' || a, 1, a, count(distinct a) from x group by a
union all select '/library/' || a || '/' || b, 2, b, 1 from (select distinct a, b from x)
union all select '/library/' || a || '/' || b || '/doc', 3, 'doc', count(*) from x group by a, b
union all select '/library/' || a || '/' || b || '/doc/line', 4, 'line', count(*) from l where line <> '' group by a, b"""
        else:
            sql = base and f"{base} select label_path, level::int as level, tag, count(*) as n from t group by all"
        query(f"path_summary_{name}", sql)(lambda s, d, n=name: path_summary(tree(s, d, n)).groupBy("label_path", "level", "tag").agg(F.sum("n").alias("n")))
        rec = "(select *, rec_level as rec from t)" if "pages" in name else "t" if name == "docs" else "(select *, 0 as rec from t)"
        sql = f"{base or DOCS} select count(*) as nodes, max(level)::bigint + 1 as depth, count(distinct label_path) as paths, count(distinct tag) as tags, max(rec)::bigint as max_rec_level, {_RECURSION} as recursion from {rec}"
        query(f"tree_stats_{name}", sql)(lambda s, d, n=name: tree_stats(tree(s, d, n)).select("nodes", "depth", "paths", "tags", "max_rec_level", "recursion"))


_register_trees()


@query("rec_level_pages", f"{PAGES} select rec_level::int as rec_level, count(*) as n, max(level)::int as deepest from t group by 1")
def rec_level_pages(spark: SparkSession, d: str) -> DataFrame:
    return tree(spark, d, "pages").groupBy("rec_level").agg(F.count("*").alias("n"), F.max("level").alias("deepest"))


@query("region_labels_wide", f"{WIDE}, k as (select parent_id, count(*) as c from t where level = 2 group by 1) select t.node_id, (1 + coalesce(c, 0))::bigint as size from t left join k on k.parent_id = t.node_id where level = 1")
def region_labels_wide(spark: SparkSession, d: str) -> DataFrame:
    return label_regions(tree(spark, d, "wide")).where("level = 1").select("node_id", (F.col("stop") - F.col("start") + 1).alias("size"))


@query("xml_round_trip")
def xml_round_trip(spark: SparkSession, d: str) -> DataFrame:
    """Users' subtrees as XML; counts by xpath and by the tree agree."""
    t = tree(spark, d, "users")
    xml = markup.tree_to_xml(t.withColumn("value", F.lit(None).cast("string")))
    return xml.select("node_id", F.expr("xpath_int(xml, 'count(/user/purchase)')").alias("purchases"), F.expr("xpath_int(xml, 'count(/user/*)')").alias("events"))


ORACLE["xml_round_trip"] = f"{USERS} select parent_id as node_id, count(*) filter (tag = 'purchase')::int as purchases, count(*)::int as events from t where level = 2 group by 1"


@query("json_leaves", "select 'k' as tag, count(*) as n, sum(json_extract_string(props, '$.k')::double) as total from events where json_extract_string(props, '$.k') is not null")
def json_leaves(spark: SparkSession, d: str) -> DataFrame:
    t = markup.tree_from_json(read(spark, d, "events"), "event_id", "props")
    return t.where("level = 2").groupBy("tag").agg(F.count("*").alias("n"), F.sum("num").alias("total"))


# Exact evaluation: (name, tree, pattern, kind, SQL of the answer over t)
_KIDS = "k as (select parent_id, count(*) filter (tag = 'line_R') as r, count(*) filter (tag = 'line_N') as n, count(*) filter (tag = 'line_A') as a, sum(num) filter (tag = 'line_R') as vr from t where tag like 'line%' group by 1)"
_NATION = "k as (select parent_id, count(*) filter (tag = 'customer') as c, count(*) filter (tag = 'supplier') as s from t where tag in ('customer', 'supplier') group by 1)"
_USER = "k as (select parent_id, count(*) filter (tag = 'purchase') as p, count(*) filter (tag = 'error') as e, count(*) filter (tag = 'click') as c from t where level = 2 group by 1)"
_TALKS = "k as (select parent_id, count(*) filter (tag = 'user') as u, count(*) filter (tag = 'assistant') as a from t where level = 2 group by 1)"
EXACT = [
    ("lp_pc", "wide", "//order/line_R", None, "select count(*) as answer from t where tag = 'line_R'"),
    ("lp_ad", "market", "//customer//line_R", None, "select count(*) as answer from t where tag = 'line_R'"),
    ("lp_rooted", "market", "/world/region/nation//order", None, "select count(*) as answer from t where tag = 'order'"),
    ("lp_wildcard", "market", "//nation/*/order", None, "select count(*) as answer from t where tag = 'order'"),
    ("lp_value_pred", "wide", "//order/line_R[.>25]", None, "select count(*) as answer from t where tag = 'line_R' and num > 25"),
    ("et_pc", "wide", "//order[/line_R]/line_N", "existential", f", {_KIDS} select count(*) as answer from t join k using (parent_id) where tag = 'line_N' and r > 0"),
    ("et_ad", "market", "//nation[.//line_R]//supplier", "existential", "select count(*) as answer from t where tag = 'supplier' and parent_id in (select c.parent_id from t l join t o on o.node_id = l.parent_id join t c on c.node_id = o.parent_id where l.tag = 'line_R')"),
    ("et_two_branches", "wide", "//order[line_R][line_A]/line_N", "existential", f", {_KIDS} select count(*) as answer from t join k using (parent_id) where tag = 'line_N' and r > 0 and a > 0"),
    ("rt_pc", "wide", "//order[line_R][line_N]", None, f", {_KIDS} select sum(r * n)::bigint as answer from k"),
    ("rt_three", "wide", "//order[line_R][line_N][line_A]", None, f", {_KIDS} select sum(r * n * a)::bigint as answer from k"),
    ("rt_ad", "market", "//customer[.//line_R][.//line_N]", None, f", {_KIDS}, c as (select o.parent_id, sum(r) as r, sum(n) as n from k join t o on o.node_id = k.parent_id group by 1) select sum(r * n)::bigint as answer from c"),
    ("rt_cross", "market", "//nation[customer][supplier]", None, f", {_NATION} select sum(c * s)::bigint as answer from k"),
    ("rt_users", "users", "//user[purchase][error]", None, f", {_USER} select sum(p * e)::bigint as answer from k"),
    ("rt_talk", "talk", "//conversation[user][assistant]", None, f", {_TALKS} select sum(u * a)::bigint as answer from k"),
    ("rt_vec", "vec", "/space/cluster_3[vec]", "regular", "select count(*) as answer from t where label_path = '/space/cluster_3/vec'"),
]


def _register_exact() -> None:
    for name, on, text, kind, sql in EXACT:
        query(name, SQL_TREES[on] + " " + sql)(lambda s, d, o=on, p=text, k=kind: match.true_size(tree(s, d, o), parse_twig(p, k)))


_register_exact()


@query("rt_enumerated", f"{WIDE} select a.parent_id as q0, a.node_id as q1, b.node_id as q2 from t a join t b on a.parent_id = b.parent_id where a.tag = 'line_R' and b.tag = 'line_N'")
def rt_enumerated(spark: SparkSession, d: str) -> DataFrame:
    return match.match_regular(tree(spark, d, "wide"), parse_twig("//order[line_R][line_N]"))


@query("rt_by_paths", ORACLE["rt_pc"])
def rt_by_paths(spark: SparkSession, d: str) -> DataFrame:
    return match.match_by_paths(tree(spark, d, "wide"), parse_twig("//order[line_R][line_N]")).agg(F.count("*").alias("answer"))


@query("rt_regions", ORACLE["rt_ad"])
def rt_regions(spark: SparkSession, d: str) -> DataFrame:
    t = label_regions(tree(spark, d, "market"), level=3)
    return match.match_regular(t, parse_twig("//customer[.//line_R][.//line_N]"), strategy="region").agg(F.count("*").alias("answer"))


@query("rt_stack", ORACLE["rt_ad"])
def rt_stack(spark: SparkSession, d: str) -> DataFrame:
    t = label_regions(tree(spark, d, "market"), level=3)
    return match.match_regular(t, parse_twig("//customer[.//line_R][.//line_N]"), strategy="stack").agg(F.count("*").alias("answer"))


@query("rt_sum", f"{WIDE}, {_KIDS} select sum(r * n)::bigint as answer, round(sum(vr * n), 4) as total from k")
def rt_sum(spark: SparkSession, d: str) -> DataFrame:
    return match.count_regular(tree(spark, d, "wide"), parse_twig("//order[line_R][line_N]"), value=1).select(F.col("answer").cast("long").alias("answer"), F.round("total", 4).alias("total"))


@query("rt_avg", f"{WIDE}, {_KIDS} select round(sum(vr * n) / sum(r * n), 6) as average from k")
def rt_avg(spark: SparkSession, d: str) -> DataFrame:
    return match.count_regular(tree(spark, d, "wide"), parse_twig("//order[line_R][line_N]"), value=1).select(F.round(F.col("total") / F.col("answer"), 6).alias("average"))


_WAYS = "list_sum([len(list_filter(own[: j - 1], lambda x: x = '{a}')) for j in range(1, len(own)) if own[j] = '{b}'])"


@query(
    "lp_pages",
    f"""{PAGES}, a as (select '//b/p' as pattern, count(*)::bigint as n, count(*)::bigint as e from t where tag = 'p' and own[-2] = 'b'
union all select '//p//p', count(*) filter (list_contains(own[:-2], 'p')), coalesce(sum(len(list_filter(own[:-2], lambda x: x = 'p'))), 0)::bigint from t where tag = 'p'
union all select '//article//b//br', count(*) filter ({_WAYS.format(a="article", b="b")} > 0), coalesce(sum({_WAYS.format(a="article", b="b")}), 0)::bigint from t where tag = 'br')
select pattern, 'nodes' as counted, n as answer from a union all select pattern, 'embeddings', e from a""",
)
def lp_pages(spark: SparkSession, d: str) -> DataFrame:
    """Nodes and embeddings of paths on recursive markup, from the path summary."""
    summary = path_summary(tree(spark, d, "pages"))
    one = lambda p, c: match.count_linear(summary, parse_twig(p), c).select(F.lit(p).alias("pattern"), F.lit(c).alias("counted"), "answer")
    out = None
    for p in ("//b/p", "//p//p", "//article//b//br"):
        for c in ("nodes", "embeddings"):
            out = one(p, c) if out is None else out.unionByName(one(p, c))
    return out


@query(
    "rt_pages",
    f"""{PAGES}, c as (select parent_id as id, count(*) filter (tag = 'br') as br, count(*) filter (tag = 'p') as p from t group by 1),
u as (select unnest(chain[:-2]) as id, tag from t where tag in ('br', 'p', 'a')), e as (select id, count(*) filter (tag = 'br') as br, count(*) filter (tag = 'p') as p, count(*) filter (tag = 'a') as a from u group by 1)
select '//b[br][p]' as pattern, coalesce(sum(br * p), 0)::bigint as answer from t join c on id = node_id where tag = 'b'
union all select '//p[.//br][.//p]', coalesce(sum(br * p), 0)::bigint from t join e on id = node_id where tag = 'p'
union all select '//body[.//a][.//p]', coalesce(sum(a * p), 0)::bigint from t join e on id = node_id where tag = 'body'""",
)
def rt_pages(spark: SparkSession, d: str) -> DataFrame:
    t, out = tree(spark, d, "pages"), None
    for p in ("//b[br][p]", "//p[.//br][.//p]", "//body[.//a][.//p]"):
        row = match.true_size(t, parse_twig(p)).withColumn("pattern", F.lit(p))
        out = row if out is None else out.unionByName(row)
    return out


@query("not_twig", f"{WIDE}, {_KIDS} select parent_id as node_id from k where r > 0 and n = 0")
def not_twig(spark: SparkSession, d: str) -> DataFrame:
    """Orders with a returned line and none that is new."""
    p = lambda x: parse_twig(x, "existential")
    return match.match_negated(tree(spark, d, "wide"), p("//order[line_R]"), p("//order[line_N]")).select("node_id")


# Sampling


def _sampled(base: str, groups: list[tuple[str, str]], f: str) -> str:
    """SQL of a sample: groups of (name, condition on t); drawn roots in d."""
    parts = " union all ".join(f"select node_id, '{g}' as g, row_number() over (order by md5('{SEED}:' || node_id), node_id) as rk, greatest(1, floor(count(*) over () * {f}))::bigint as m, count(*) over () as n from t where {c}" for g, c in groups)
    return f"{base}, ranked as ({parts}), d as (select * from ranked where rk <= m), nm as (select sum(n) as n, sum(m) as m from (select g, max(n) as n, max(m) as m from ranked group by g))"


_WG = [(x, f"tag = '{x}'") for x in ("order", "part", "supplier", "customer")]
WIDE_10 = _sampled(WIDE, _WG, "0.1")
WIDE_1 = _sampled(WIDE, _WG, "0.01")


def _plan(spark: SparkSession, d: str, name: str, f: str, **variants) -> DataFrame:
    plan = plan_for(tree(spark, d, name), f, **variants)
    return spark.createDataFrame([(g.key, g.level, g.n, g.m) for g in plan.groups], "key string, level int, n long, m long")


@query("plan_wide_1pct", f"{WIDE_1} select g as key, 1::int as level, max(n) as n, max(m) as m from ranked group by g having max(n) * 0.01 >= 1")
def plan_wide_1pct(spark: SparkSession, d: str) -> DataFrame:
    return _plan(spark, d, "wide", "0.01")


@query("plan_gt_vs_ge", f"{WIDE_1} select g as key, 1::int as level, max(n) as n, max(m) as m from ranked group by g having max(n) * 0.01 > 1")
def plan_gt_vs_ge(spark: SparkSession, d: str) -> DataFrame:
    return _plan(spark, d, "wide", "0.01", threshold="gt")


@query(
    "plan_market_04pct",
    """with l3 as (select count(*) as n from customer) select case when n * 0.004 >= 1 then 'customer' else 'order' end as key, (case when n * 0.004 >= 1 then 3 else 4 end)::int as level,
case when n * 0.004 >= 1 then n else (select count(*) from orders) end as n, floor(case when n * 0.004 >= 1 then n else (select count(*) from orders) end * 0.004)::bigint as m from l3
union all select 'supplier', 3, count(*), floor(count(*) * 0.004)::bigint from supplier having count(*) * 0.004 >= 1""",
)
def plan_market_04pct(spark: SparkSession, d: str) -> DataFrame:
    return _plan(spark, d, "market", "0.004")


@query("plan_by_label_path", f"{PAGES}, s as (select label_path as key, level::int as level, count(*) as n from t group by 1, 2) select key, level, n, floor(n * 0.1)::bigint as m from s where n >= 10 and not exists (select 1 from s q where q.n >= 10 and starts_with(s.key, q.key || '/'))")
def plan_by_label_path(spark: SparkSession, d: str) -> DataFrame:
    return _plan(spark, d, "pages", "0.1", group_by="label_path")


@query(
    "plan_by_tag",
    f"""{PAGES}, g as (select tag from t group by 1 having count(*) >= 10), r as (select tag as key, min(level)::int as level, count(*) as n from t where tag in (from g) and not exists (select 1 from (select unnest(own[:-2]) as x) where x in (from g)) group by 1)
select key, level, n, greatest(1, floor(n * 0.1))::bigint as m from r""",
)
def plan_by_tag(spark: SparkSession, d: str) -> DataFrame:
    return _plan(spark, d, "pages", "0.1", group_by="tag")


@query("srswor_orders", f"{WIDE_1} select node_id from d where g = 'order'")
def srswor_orders(spark: SparkSession, d: str) -> DataFrame:
    roots = tree(spark, d, "wide").where("tag = 'order'").select(F.lit(0).alias("gid"), "node_id")
    n = read(spark, d, "orders").count()
    return srswor(roots, [(0, n, max(1, n // 100))], SEED).select("node_id")


# The nodes of a sample whose groups stand at level 1, by joins.
_CUT = "c as (select t.* from t semi join d on t.node_id = d.node_id union all select t.* from t semi join d on t.parent_id = d.node_id union all select * from t where level = 0)"


@query("sample_wide_10pct", f"{WIDE_10}, {_CUT} select node_id, tag from c")
def sample_wide(spark: SparkSession, d: str) -> DataFrame:
    return subtree_sample(tree(spark, d, "wide"), "0.1", SEED).nodes.select("node_id", "tag")


@query("sample_users_10pct", f"{_sampled(USERS, [('user', 'level = 1')], '0.1')}, {_CUT} select node_id, tag from c")
def sample_users(spark: SparkSession, d: str) -> DataFrame:
    return subtree_sample(tree(spark, d, "users"), "0.1", SEED).nodes.select("node_id", "tag")


@query(
    "sample_pages_10pct",
    f"""{_sampled(PAGES, [('page', 'level = 1')], '0.1')}, c as (select t.* from t semi join d on t.chain[2] = d.node_id)
select count(*) + 1 as nodes, 1::bigint as kept_nodes, count(*) as drawn_nodes, (count(*) + 1) * 16 as model_bytes, null::double as budget_nodes, null::double as budget_error from c""",
)
def sample_pages(spark: SparkSession, d: str) -> DataFrame:
    return budget_report(subtree_sample(tree(spark, d, "pages"), "0.1", SEED))


@query("node_sample_wide", f"{WIDE}, r as (select node_id, tag, row_number() over (partition by tag order by md5('{SEED}:' || node_id), node_id) as rk, count(*) over (partition by tag) as n from t) select tag, count(*) as m from r where rk <= greatest(1, floor(n * 0.1)) group by tag")
def node_sample_wide(spark: SparkSession, d: str) -> DataFrame:
    return node_sample(tree(spark, d, "wide"), "0.1", SEED)[0].groupBy("tag").agg(F.count("*").alias("m"))


@query("group_size_stats", f"{WIDE}, s as (select r.tag as key, r.node_id, 1 + count(c.node_id) as size from t r left join t c on c.parent_id = r.node_id where r.level = 1 group by 1, 2) select key, count(*) as n, round(avg(size), 9) as mean, min(size) as least, max(size) as most from s group by key")
def group_sizes(spark: SparkSession, d: str) -> DataFrame:
    t = tree(spark, d, "wide")
    return group_size_stats(t, plan_for(t, "0.1")).select("key", "n", F.round("mean", 9).alias("mean"), "least", "most")


@query("size_report", f"{WIDE_10}, {_CUT} select count(*) as nodes, 1::bigint as kept_nodes, count(*) * 16 as model_bytes from c")
def size_report(spark: SparkSession, d: str) -> DataFrame:
    return budget_report(subtree_sample(tree(spark, d, "wide"), "0.1", SEED)).select("nodes", "kept_nodes", "model_bytes")


@query("budget_fraction", f"{WIDE} select round(25000 / (count(*) * 16.0), 9)::double as fraction from t")
def budget_fraction(spark: SparkSession, d: str) -> DataFrame:
    n = tree(spark, d, "wide").count()
    return spark.createDataFrame([(round(float(fraction_from_budget(25_000, n * 16)), 9),)], "fraction double")


# Estimates

_Y1 = f"{WIDE_10}, {_KIDS}, y as (select (r * n)::double as y, (vr * n)::double as v from k where parent_id in (select node_id from d) and r * n > 0), s as (select coalesce(sum(y), 0) as y, coalesce(sum(y * y), 0) as yy, sum(v) as v, max(y) as hi, count(*) as k from y)"
_VAR = f"{_Y1}, e as (select y, n, m, y * n / m as est, v * n / m as est_sum, hi, n::double * n * ((yy - y * y / m) / (m - 1)) / m * (1 - m / n) as var from s, nm)"
_TWIG = "//order[line_R][line_N]"


_SAMPLES: dict[tuple, SampleTree] = {}


def sampled(spark: SparkSession, d: str, name: str = "wide", f: str = "0.1") -> SampleTree:
    """The stored sample of a tree: drawn once in a session, as a synopsis is, and used by all estimates on it."""
    key = (spark.sparkContext.applicationId, d, name, f)
    if key in _SAMPLES:
        try:
            _SAMPLES[key].nodes.limit(1).collect()
            return _SAMPLES[key]
        except Exception:  # its files were removed meanwhile
            del _SAMPLES[key]
    _SAMPLES[key] = subtree_sample(tree(spark, d, name), f, SEED)
    return _SAMPLES[key]


def _estimated(spark: SparkSession, d: str, name: str = "wide", text: str = _TWIG, kind: str | None = None, f: str = "0.1", **more) -> DataFrame:
    return estimate.estimate(sampled(spark, d, name, f), parse_twig(text, kind), **more)


_r = lambda c, a=None: F.round(c, 6).alias(a or c)


@query("est_rt_span1", f"{_VAR} select y::bigint as y, n::bigint as n, m::bigint as m, round(est, 6) as est from e")
def est_rt(spark: SparkSession, d: str) -> DataFrame:
    return _estimated(spark, d).select("y", "n", "m", _r("est"))


@query("est_lp", f"{WIDE_10}, s as (select count(*) as y from t where tag = 'line_R' and parent_id in (select node_id from d)) select y::bigint as y, round(y * n / m, 6) as est from s, nm")
def est_lp(spark: SparkSession, d: str) -> DataFrame:
    return _estimated(spark, d, text="//order/line_R").select("y", _r("est"))


@query("est_et", f"{WIDE_10}, {_KIDS}, s as (select count(*) as y from t join k using (parent_id) where tag = 'line_N' and r > 0 and parent_id in (select node_id from d)) select y::bigint as y, round(y * n / m, 6) as est from s, nm")
def est_et(spark: SparkSession, d: str) -> DataFrame:
    return _estimated(spark, d, text="//order[/line_R]/line_N", kind="existential").select("y", _r("est"))


@query("est_by_span", f"{_Y1} select 1::int as i, y::bigint as y from s where y > 0")
def est_by_span(spark: SparkSession, d: str) -> DataFrame:
    return estimate.span_counts(sampled(spark, d), parse_twig(_TWIG))


@query("est_simple", f"{_VAR} select round(est, 6) as est, round(var, 4) as var from e")
def est_simple(spark: SparkSession, d: str) -> DataFrame:
    return estimate.estimate_simple(sampled(spark, d), parse_twig(_TWIG)).select(_r("est"), F.round("var", 4).alias("var"))


@query("est_sum_avg", f"{_VAR} select round(est_sum, 4) as est_sum, round(est_sum / est, 6) as est_avg from e")
def est_sum_avg(spark: SparkSession, d: str) -> DataFrame:
    return _estimated(spark, d, value=1).select(F.round("est_sum", 4).alias("est_sum"), _r("est_avg"))


@query("est_stratified", f"{WIDE_10}, {_KIDS}, o as (select max(n) as n, max(m) as m from ranked where g = 'order'), s as (select coalesce(sum(r * n), 0) as y from k where parent_id in (select node_id from d)) select round(y * n / m, 6) as est from s, o")
def est_stratified(spark: SparkSession, d: str) -> DataFrame:
    return _estimated(spark, d, pooling="stratified").select(_r("est"))


@query(
    "est_restricted",
    f"""{WIDE_10}, {_KIDS}, o as (select max(n)::double as n, max(m)::double as m from ranked where g = 'order'), y as (select r * n as y from k semi join d on k.parent_id = d.node_id), s as (select coalesce(sum(y), 0)::double as y, coalesce(sum(y * y), 0)::double as yy from y)
select n::bigint as n, m::bigint as m, round(y * n / m, 6) as est, round(sqrt(case when n <= m then 0 else n * n * greatest((yy - y * y / m) / (m - 1), 0) / m * (1 - m / n) end), 6) as sd from s, o""",
)
def est_restricted(spark: SparkSession, d: str) -> DataFrame:
    return _estimated(spark, d, restrict=True).select("n", "m", _r("est"), _r("sd"))


# Customers and suppliers are drawn, nations kept: a match joins two subtrees.
_MG = [("customer", "tag = 'customer'"), ("supplier", "tag = 'supplier'")]
_CROSS = f"""{_sampled(MARKET, _MG, '0.03')}, b as (select t.parent_id, count(*) filter (tag = 'customer') as c, count(*) filter (tag = 'supplier') as s from t join d using (node_id) group by 1),
s as (select coalesce(sum(c * s), 0)::double as y from b)"""


@query("est_rt_cross_b2", f"{_CROSS} select y::bigint as y, n::bigint as n, m::bigint as m, round(y * n * (n - 1) / (m * (m - 1)), 6) as est from s, nm")
def est_cross(spark: SparkSession, d: str) -> DataFrame:
    return _estimated(spark, d, "market", "//nation[customer][supplier]", f="0.03").select("y", "n", "m", _r("est"))


@query("var_thm2_i2", f"{_CROSS} , e as (select y, n::double as n, m::double as m, n * (n - 1) / 2.0 as cn, m * (m - 1) / 2.0 as cm from s, nm) select round(cn * cn * ((y - y * y / cm) / (cm - 1)) / cm * (1 - cm / cn), 2) as var from e")
def var_span2(spark: SparkSession, d: str) -> DataFrame:
    return _estimated(spark, d, "market", "//nation[customer][supplier]", f="0.03").select(F.round("var", 2).alias("var"))


@query("est_cross_stratified", f"{_CROSS}, c as (select max(n) as n, max(m) as m from ranked where g = 'customer'), p as (select max(n) as n, max(m) as m from ranked where g = 'supplier') select round(y * c.n / c.m * p.n / p.m, 6) as est from s, c, p")
def est_cross_stratified(spark: SparkSession, d: str) -> DataFrame:
    return _estimated(spark, d, "market", "//nation[customer][supplier]", f="0.03", pooling="stratified").select(_r("est"))


# Both spans at once: a customer and a supplier, or a customer's order beside a supplier, in two drawn subtrees.
_SPANS = f"""{_CROSS.replace("s as (select coalesce(sum(c * s)", "s0 as (select coalesce(sum(c * s)")}, o as (select parent_id as cust, count(*)::double as k from t where tag = 'order' group by 1),
pc as (select t.parent_id, t.node_id, coalesce(k, 0) as k from t join d using (node_id) left join o on o.cust = t.node_id where tag = 'customer'), ps as (select t.parent_id, t.node_id from t join d using (node_id) where tag = 'supplier'),
y as (select pc.node_id as a, ps.node_id as b, k as y from pc join ps using (parent_id) where k > 0), s as (select coalesce(sum(y), 0)::double as y, coalesce(sum(y * y), 0)::double as yy from y),
e as (select y, yy, n::double as n, m::double as m, n * (n - 1) / 2.0 as cn, m * (m - 1) / 2.0 as cm from s, nm)"""


@query("est_approx_matches", f"{WIDE_10} select a.parent_id as q0, a.node_id as q1, b.node_id as q2, 1::int as i, round(n::double / m, 6) as weight from t a join t b on a.parent_id = b.parent_id semi join d on a.parent_id = d.node_id cross join nm where a.tag = 'line_R' and b.tag = 'line_N'")
def est_approx_matches(spark: SparkSession, d: str) -> DataFrame:
    """The answers found in the sample, each with the number of answers it stands for."""
    return estimate.approx_matches(sampled(spark, d), parse_twig(_TWIG)).withColumn("weight", F.round("weight", 6))


@query(
    "est_mixed_spans",
    f"""{WIDE_10}, k as (select t.node_id, p.node_id as top, t.tag from t join d on t.parent_id = d.node_id join t p on p.node_id = t.parent_id), a as (select top, count(*)::double as x from k where tag = 'line_R' group by 1), b as (select top, count(*)::double as x from k where tag = 'line_A' group by 1),
w as (select coalesce(sum(a.x * b.x), 0) as y from a join b using (top)), f as (select (select coalesce(sum(x), 0) from a) * (select coalesce(sum(x), 0) from b) as y)
select 1::int as i, w.y::bigint as y, round(w.y * n / m, 4) as est from w, nm union all select 2, (f.y - w.y)::bigint, round((f.y - w.y) * n * (n - 1) / (m::double * (m - 1)), 4) from w, f, nm""",
)
def est_mixed_spans(spark: SparkSession, d: str) -> DataFrame:
    """Answers below the root that lie in one drawn subtree, and in two, with what each kind adds to the estimate."""
    s = sampled(spark, d)
    by = estimate.span_counts(s, parse_twig("/shop[.//line_R][.//line_A]"))
    return by.select("i", "y", F.round(F.col("y") * S.binomial_ratio(s.n, s.m, F.col("i")), 4).alias("est"))


@query("naive_est_rt")
def naive_est_rt(spark: SparkSession, d: str) -> DataFrame:
    drawn, sizes = node_sample(tree(spark, d, "wide"), "0.1", SEED)
    return estimate.naive_estimate(drawn, sizes, parse_twig(_TWIG)).select("y", _r("est"))


ORACLE["naive_est_rt"] = f"""{WIDE}, r as (select *, row_number() over (partition by tag order by md5('{SEED}:' || node_id), node_id) as rk, count(*) over (partition by tag) as n from t),
x as (select * from r where rk <= greatest(1, floor(n * 0.1))), f as (select exp(sum(ln(n / greatest(1, floor(n * 0.1))))) as f from (select distinct tag, n from r where tag in ('order', 'line_R', 'line_N'))),
y as (select count(*) as y from x o join x a on a.parent_id = o.node_id join x b on b.parent_id = o.node_id where o.tag = 'order' and a.tag = 'line_R' and b.tag = 'line_N') select y, round(y * f, 6) as est from y, f"""


@query("var_thm3", f"{_VAR} select round(var, 4) as var, round(sqrt(var), 6) as sd from e")
def var_simple(spark: SparkSession, d: str) -> DataFrame:
    return _estimated(spark, d).select(F.round("var", 4).alias("var"), _r("sd"))


def _interval(kind: str, half: str) -> None:
    @query(f"ci_{kind}", f"{_VAR}, h as (select est, {half} as half from e) select round(est - half, 4) as lo, round(est, 4) as est, round(est + half, 4) as hi from h")
    def interval(spark: SparkSession, d: str) -> DataFrame:
        return _estimated(spark, d).select(*(F.round(F.col(f"{kind}.{c}"), 4).alias(c) for c in ("lo", "est", "hi")))


_interval("normal", "1.959963984540054 * sqrt(var)")
_interval("chebyshev", "sqrt(var / 0.05)")
_interval("bounded", "hi * sqrt(ln(2 / 0.05) / (2 * m)) * n")


@query("confidence_of", f"{_VAR} select round(1 - least(1, var / (1000.0 * 1000.0)), 6) as confidence from e")
def confidence_of(spark: SparkSession, d: str) -> DataFrame:
    return _estimated(spark, d).select(F.round(S.confidence_chebyshev(F.lit(1000.0), F.col("var")), 6).alias("confidence"))


@query("var_bound", f"{_SPANS} select y::bigint as y, round(y * n * (n - 1) / (m * (m - 1)), 6) as est, round(sqrt(case when cn <= cm then 0 else cn * cn * greatest((yy - y * y / cm) / (cm - 1), 0) / cm * (1 - cm / cn) end), 4) as sd, m >= 2 as valid from e")
def var_bound(spark: SparkSession, d: str) -> DataFrame:
    """The bound over all spans of a pattern whose branches may lie in several subtrees."""
    return _estimated(spark, d, "market", "//nation[customer/order][supplier]", f="0.03").select("y", _r("est"), F.round("sd", 4).alias("sd"), "valid")


# Baselines


@query("kernel_counts", f"{WIDE} select coalesce(p.tag, '') as parent_tag, t.tag, 0::int as rec_level, count(distinct t.parent_id) as parents, count(*) as children from t left join t p on p.node_id = t.parent_id group by all")
def kernel_counts(spark: SparkSession, d: str) -> DataFrame:
    return kernel.kernel(tree(spark, d, "wide"))


@query("kernel_paths", f"{MARKET} select label_path, round(count(*)::double, 6) as card from t group by 1")
def kernel_paths(spark: SparkSession, d: str) -> DataFrame:
    """On a tree where each tag has one parent tag the unfolded paths are exact."""
    syn = kernel.build_kernel(tree(spark, d, "market"))
    return spark.createDataFrame([(p, round(c, 6)) for p, (c, _) in syn.paths.items()], "label_path string, card double")


@query("kernel_est_lp", f"{MARKET} select count(*)::double as est from t where tag = 'line_R'")
def kernel_est_lp(spark: SparkSession, d: str) -> DataFrame:
    syn = kernel.build_kernel(tree(spark, d, "market"))
    return spark.createDataFrame([(round(kernel.estimate_kernel(syn, parse_twig("//customer//line_R")), 6),)], "est double")


@query("kernel_est_et", f"{WIDE}, {_KIDS} select round((select count(*) from t where tag = 'line_N') * (select count(*) from k where r > 0) / (select count(*) from t where tag = 'order')::double, 6) as est")
def kernel_est_et(spark: SparkSession, d: str) -> DataFrame:
    syn = kernel.build_kernel(tree(spark, d, "wide"))
    return spark.createDataFrame([(round(kernel.estimate_kernel(syn, parse_twig("//order[/line_R]/line_N", "existential")), 6),)], "est double")


@query("kernel_corrections")
def kernel_corrections(spark: SparkSession, d: str) -> DataFrame:
    t = tree(spark, d, "pages")
    return kernel.corrections(path_summary(t), kernel.build_kernel(t)).select("label_path", "n", _r("estimate"), _r("error"))


@query("kernel_without_recursion")
def kernel_without_recursion(spark: SparkSession, d: str) -> DataFrame:
    t = tree(spark, d, "pages")
    return kernel.corrections(path_summary(t), kernel.build_kernel(t, recursion=False)).select("label_path", "n", _r("estimate"), _r("error"))


@query("stable_summary_wide", f"{WIDE}, {_KIDS}, s as (select t.tag, r, n, a from t left join k on k.parent_id = t.node_id where level > 0) select tag, count(*) as clusters, sum(c)::bigint as nodes from (select tag, r, n, a, count(*) as c from s group by all) group by tag union all select 'shop', 1, 1")
def stable_summary_wide(spark: SparkSession, d: str) -> DataFrame:
    clusters = cluster.stable_summary(tree(spark, d, "wide"))[0]
    return clusters.groupBy("tag").agg(F.count("*").alias("clusters"), F.sum("n").alias("nodes"))


@query("cluster_est_rt", ORACLE["rt_pc"].replace("as answer", "as est").replace("::bigint", "::double"))
def cluster_est_rt(spark: SparkSession, d: str) -> DataFrame:
    """The stable summary is lossless for child steps."""
    syn = cluster.build_stable(tree(spark, d, "wide"))
    return spark.createDataFrame([(round(cluster.estimate_cluster(syn, parse_twig(_TWIG)), 6),)], "est double")


@query("cluster_merge")
def cluster_merge(spark: SparkSession, d: str) -> DataFrame:
    stable = cluster.build_stable(tree(spark, d, "wide"))
    rows = []
    for kb in (1, 2, 5):
        syn = cluster.compress(stable, kb * 1000)
        rows.append((kb, len(syn.tag), syn.size_bytes, cluster.estimate_cluster(syn, parse_twig(_TWIG)), cluster.has_cycle(syn)))
    return spark.createDataFrame(rows, "budget_kb int, clusters int, bytes int, est double, cycle boolean")


@query("child_histogram", f"{WIDE}, c as (select t.parent_id, p.tag as parent_tag, t.tag, count(*) as children from t join t p on p.node_id = t.parent_id group by all) select parent_tag, tag, children, count(*) as parents from c group by all")
def child_histogram(spark: SparkSession, d: str) -> DataFrame:
    return cluster.child_histogram(tree(spark, d, "wide"))


_A, _B, _SS = "'cluster synopsis'", "'kernel synopsis'", "'subtree sampling'"
_METHODS = f"(values ({_A}), ({_B}), ({_SS})) x(m)"
_EVENTS = "u as (select parent_id, count(*) filter (tag = 'purchase') as p, count(*) filter (tag = 'error') as e from t where level = 2 group by 1)"


@query(
    "capabilities",
    f"""{USERS}, {_EVENTS}, z as (select 'linear' as k, sum(p)::bigint as size from u union all select 'existential', sum(case when p > 0 then e else 0 end)::bigint from u union all select 'regular', sum(p * e)::bigint from u)
select m as method, a as axis, k as kind, (m = {_SS} or (m = {_A} and a = 'child') or (m = {_B} and k <> 'regular')) as supported, size as true_size from {_METHODS}, (values ('child'), ('descendant')) y(a), z""",
)
def capabilities(spark: SparkSession, d: str) -> DataFrame:
    return measure.capabilities(tree(spark, d, "users"))


@query(
    "uncertainty_support",
    f"""{_sampled(USERS, [('user', 'level = 1')], '0.5')}, {_EVENTS}, s as (select sum(p)::double as y, sum(p * p)::double as yy from u where parent_id in (select node_id from d)),
e as (select y * n / m as est, n::double * n * ((yy - y * y / m) / (m - 1)) / m * (1 - m / n) as var from s, nm)
select m as method, m = {_SS} as intervals, case when m = {_SS} then round(est - 1.959963984540054 * sqrt(var), 4) end as lo, case when m = {_SS} then round(est + 1.959963984540054 * sqrt(var), 4) end as hi from {_METHODS}, e""",
)
def uncertainty_support(spark: SparkSession, d: str) -> DataFrame:
    return measure.uncertainty_support(tree(spark, d, "users")).select("method", "intervals", F.round("lo", 4).alias("lo"), F.round("hi", 4).alias("hi"))


# Measures and experiments


@query("monte_carlo")
def monte_carlo(spark: SparkSession, d: str) -> DataFrame:
    return measure.monte_carlo(tree(spark, d, "wide"), parse_twig(_TWIG), "0.05", range(50)).select("seed", _r("est"), _r("var"), "true_size")


@query("coverage")
def coverage(spark: SparkSession, d: str) -> DataFrame:
    return measure.coverage(measure.monte_carlo(tree(spark, d, "wide"), parse_twig(_TWIG), "0.05", range(100)))


def _experiment(name: str, on: str) -> None:
    @query(f"experiment_{name}")
    def experiment(spark: SparkSession, d: str) -> DataFrame:
        t = tree(spark, d, on).cache()
        try:
            results = measure.compare(t, on, kernel_kb=(15, 20, 25, 50, 100))
            return measure.relative_error(results, "dataset", "grp", "set_no", "method", "budget_kb")
        finally:
            t.unpersist()


for _name in TREES:
    _experiment(_name, _name)


@query("error_cube")
def error_cube(spark: SparkSession, d: str) -> DataFrame:
    return measure.error_cube(measure.compare(tree(spark, d, "users").cache(), "users"))


@query("error_vs_budget")
def error_vs_budget(spark: SparkSession, d: str) -> DataFrame:
    return measure.error_vs_budget(measure.compare(tree(spark, d, "wide").cache(), "wide", budgets_kb=(10, 25, 50, 100, 200), methods=measure.METHODS[:1]))


@query("construction_times")
def construction_times(spark: SparkSession, d: str) -> DataFrame:
    names = ("wide", "market", "pages_light", "pages")
    return measure.construction_times(spark, {n: tree(spark, d, n) for n in names})


@query("construction_cut")
def construction_cut(spark: SparkSession, d: str) -> DataFrame:
    """A 4% cut of the complex tree, as pages drawn at random."""
    t = tree(spark, d, "pages")
    cut = subtree_sample(t, "0.04", SEED).nodes.drop("gid", "group_root")
    return measure.construction_times(spark, {"pages 4%": cut})


@query("redraw_cost")
def redraw_cost(spark: SparkSession, d: str) -> DataFrame:
    """Seconds of a first draw, and of a new one after a change of the tree."""
    t = tree(spark, d, "users").cache()
    n = t.count()
    first, build = measure.timed(lambda: subtree_sample(t, "0.1", SEED))
    _, again = measure.timed(lambda: redraw(first, t, SEED + 1))
    t.unpersist()
    return spark.createDataFrame([(n, build, again)], "nodes long, build_seconds double, redraw_seconds double")


@query("redraw_users", f"{_sampled(USERS, [('user', 'level = 1')], '0.1')} select 'all' as days, count(*) as nodes from t where node_id in (select node_id from d) or parent_id in (select node_id from d) or level = 0")
def redraw_users(spark: SparkSession, d: str) -> DataFrame:
    """The sample redrawn after all days have arrived."""
    events = read(spark, d, "events")
    early = events.where(F.col("ts") < events.agg(F.expr("min(ts) + (max(ts) - min(ts)) / 2")).first()[0])
    first = subtree_sample(relational.users_of(early), "0.1", SEED)
    return redraw(first, relational.users_of(events), SEED).nodes.agg(F.count("*").alias("nodes")).select(F.lit("all").alias("days"), "nodes")


# Operators around the methods


@query("around_semi", f"{WIDE}, {_KIDS} select node_id from t where tag = 'order' and node_id in (select parent_id from k where r > 0)")
def around_semi(spark: SparkSession, d: str) -> DataFrame:
    return match.match_existential(tree(spark, d, "wide"), parse_twig("//order[line_R]", "existential")).select("node_id")


@query("around_anti", f"{WIDE} select node_id from t anti join (select distinct parent_id from t where tag like 'line%') x on x.parent_id = t.node_id where tag = 'order'")
def around_anti(spark: SparkSession, d: str) -> DataFrame:
    t = tree(spark, d, "wide")
    return t.where("tag = 'order'").join(t.where("level = 2").select(F.col("parent_id").alias("node_id")), "node_id", "left_anti").select("node_id")


@query("around_range_join", ORACLE["rt_pc"].replace("sum(r * n)", "sum(r)"))
def around_range_join(spark: SparkSession, d: str) -> DataFrame:
    t = label_regions(tree(spark, d, "wide"))
    return match._contained(t.where("tag = 'order'"), t.where("tag = 'line_R'"), "region").agg(F.count("*").alias("answer"))


@query("around_asof", "select p.event_id, max(c.ts) as click_ts from events p left join events c on c.user_id = p.user_id and c.event_type = 'click' and c.ts <= p.ts where p.event_type = 'purchase' group by 1")
def around_asof(spark: SparkSession, d: str) -> DataFrame:
    """The last click of the same user before each purchase, by a running maximum instead of a join."""
    e = read(spark, d, "events").where("event_type in ('click', 'purchase')")
    before = Window.partitionBy("user_id").orderBy("ts").rangeBetween(Window.unboundedPreceding, Window.currentRow)
    return e.withColumn("click_ts", F.max(F.when(F.col("event_type") == "click", F.col("ts"))).over(before)).where("event_type = 'purchase'").select("event_id", "click_ts")


@query("around_rollup", f"{WIDE} select level::int as level, tag, count(*) as n from t group by rollup (level, tag)")
def around_rollup(spark: SparkSession, d: str) -> DataFrame:
    return tree(spark, d, "wide").rollup("level", "tag").agg(F.count("*").alias("n"))


@query("around_pivot", f"{WIDE} select parent_id as node_id, count(*) filter (tag = 'line_A') as a, count(*) filter (tag = 'line_N') as n, count(*) filter (tag = 'line_R') as r from t where level = 2 group by 1")
def around_pivot(spark: SparkSession, d: str) -> DataFrame:
    t = tree(spark, d, "wide").where("level = 2").groupBy(F.col("parent_id").alias("node_id")).pivot("tag", ["line_A", "line_N", "line_R"]).count()
    return t.select("node_id", *(F.coalesce(f"line_{x.upper()}", F.lit(0)).alias(x) for x in "anr"))


@query("around_sessions", "with g as (select user_id, ts, case when ts - lag(ts) over (partition by user_id order by ts) <= interval 30 minutes then 0 else 1 end as fresh from events), s as (select user_id, sum(fresh) over (partition by user_id order by ts rows unbounded preceding) as k from g) select user_id, max(k)::bigint as sessions from s group by 1")
def around_sessions(spark: SparkSession, d: str) -> DataFrame:
    e = read(spark, d, "events")
    by = Window.partitionBy("user_id").orderBy("ts")
    gap = F.col("ts") - F.lag("ts").over(by)
    fresh = F.when(gap <= F.expr("interval 30 minutes"), 0).otherwise(1)
    return e.withColumn("fresh", fresh).groupBy("user_id").agg(F.sum("fresh").alias("sessions"))


@query("around_windows", "select time_bucket(interval 1 day, ts) as start, event_type, count(*) as n from events group by all")
def around_windows(spark: SparkSession, d: str) -> DataFrame:
    return read(spark, d, "events").groupBy(F.window("ts", "1 day").alias("w"), "event_type").agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "event_type", "n")


@query("around_setops", f"{WIDE}, {_KIDS} select parent_id as node_id from k where r > 0 intersect select parent_id from k where n > 0")
def around_setops(spark: SparkSession, d: str) -> DataFrame:
    t = tree(spark, d, "wide").where("level = 2")
    side = lambda tag: t.where(F.col("tag") == tag).select(F.col("parent_id").alias("node_id"))
    return side("line_R").intersect(side("line_N"))


@query("around_topk", f"{WIDE} select node_id, num from t where tag = 'order' order by num desc, node_id limit 20")
def around_topk(spark: SparkSession, d: str) -> DataFrame:
    return tree(spark, d, "wide").where("tag = 'order'").select("node_id", "num").orderBy(F.desc("num"), "node_id").limit(20)


@query("around_cube", f"{WIDE} select level::int as level, tag, count(*) as n from t group by cube (level, tag)")
def around_cube(spark: SparkSession, d: str) -> DataFrame:
    return tree(spark, d, "wide").cube("level", "tag").agg(F.count("*").alias("n"))


@query("around_grouping_sets", f"{WIDE} select level::int as level, tag, count(*) as n from t group by grouping sets ((level), (tag))")
def around_grouping_sets(spark: SparkSession, d: str) -> DataFrame:
    return tree(spark, d, "wide").groupingSets([["level"], ["tag"]], "level", "tag").agg(F.count("*").alias("n")).select("level", "tag", "n")


@query("around_unpivot", f"{WIDE} select parent_id as node_id, tag, count(*) as n from t where level = 2 group by 1, 2")
def around_unpivot(spark: SparkSession, d: str) -> DataFrame:
    """Counts of children as columns, turned back into rows."""
    wide = tree(spark, d, "wide").where("level = 2").groupBy(F.col("parent_id").alias("node_id")).pivot("tag", ["line_A", "line_N", "line_R"]).count()
    return wide.unpivot("node_id", ["line_A", "line_N", "line_R"], "tag", "n").where("n is not null")


@query("around_approx")
def around_approx(spark: SparkSession, d: str) -> DataFrame:
    return tree(spark, d, "wide").groupBy("tag").agg(F.approx_count_distinct("node_id").alias("nodes"), F.percentile_approx("num", [0.1, 0.5, 0.9]).alias("quantiles"))


@query("sql_surface", ORACLE["rt_pc"])
def sql_surface(spark: SparkSession, d: str) -> DataFrame:
    """Plain SQL over a registered tree; the same text runs on its sample."""
    from .sql import register

    register(spark).add("wide", tree(spark, d, "wide"))
    return spark.sql("select count(*) as answer from tree_wide o join tree_wide a on a.parent_id = o.node_id join tree_wide b on b.parent_id = o.node_id where o.tag = 'order' and a.tag = 'line_R' and b.tag = 'line_N'")


@query("around_udtf")
def around_udtf(spark: SparkSession, d: str) -> DataFrame:
    """Elements of pages by tag, through the SQL table function."""
    from .sql import register

    register(spark)
    read(spark, d, "pages").createOrReplaceTempView("pages_now")
    return spark.sql("select m.tag, count(*) as n from pages_now, lateral parse_markup(html) m where m.kind = 'element' group by m.tag")


@query("around_ordered", f"{WIDE}, x as (select parent_id, node_id, tag from t where level = 2) select count(*) as answer from x a join x b on a.parent_id = b.parent_id and a.node_id < b.node_id where a.tag = 'line_R' and b.tag = 'line_N'")
def around_ordered(spark: SparkSession, d: str) -> DataFrame:
    """Returned lines that stand before a new one of the same order."""
    return match.match_ordered(label_regions(tree(spark, d, "wide")), parse_twig("//order[line_R][line_N]")).agg(F.count("*").alias("answer"))


_STATS = " union all ".join(
    f"select * from ({SQL_TREES[n]} select '{n}' as dataset, count(*) as nodes, count(*) as elements, max(level)::bigint + 1 as depth, count(distinct label_path) as paths, count(distinct tag) as tags, max(rec)::bigint as max_rec_level, {_RECURSION} as recursion, sum(2 * len(tag) + 5)::bigint as text_bytes from (select *, {'rec_level' if 'pages' in n else '0'} as rec from t))"
    for n in ("wide", "market", "pages_light", "pages")
)


@query("dataset_statistics", _STATS)
def dataset_statistics(spark: SparkSession, d: str) -> DataFrame:
    """Size, depth and recursion of the trees that stand for the three datasets."""
    out = None
    for name in ("wide", "market", "pages_light", "pages"):
        row = tree_stats(tree(spark, d, name)).withColumn("dataset", F.lit(name))
        out = row if out is None else out.unionByName(row)
    return out


@query("error_by_depth")
def error_by_depth(spark: SparkSession, d: str) -> DataFrame:
    """Errors of a small cluster synopsis on rooted paths of the recursive tree, by depth."""
    t = tree(spark, d, "pages").cache()
    syn = cluster.compress(cluster.build_stable(t), 3000)
    rows = [(r["label_path"], r["n"]) for r in path_summary(t).groupBy("label_path").agg(F.sum("n").alias("n")).collect()]
    return spark.createDataFrame(list(cluster.error_by_depth(syn, rows).items()), "depth int, mean_error double")


_ENDS = [("normal", "1.959963984540054 * sqrt(var)"), ("chebyshev", "sqrt(var / 0.05)"), ("bounded", "hi * sqrt(ln(2 / 0.05) / (2 * m)) * n")]


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """``//order[line_R][line_N]`` at a fraction of 10%, with its variance and the ends of three intervals."""
    ends = [F.round(F.col(f"{k}.{e}"), 4).alias(f"{k}_{e}") for k, _ in _ENDS for e in ("lo", "hi")]
    return _estimated(spark, sf_dir).select("y", "n", "m", "valid", _r("est"), F.round("var", 4).alias("var"), *ends)


query("flagship", f"{_VAR} select y::bigint as y, n::bigint as n, m::bigint as m, m >= 2 as valid, round(est, 6) as est, round(var, 4) as var, {', '.join(f'round(est {sign} {half}, 4) as {k}_{e}' for k, half in _ENDS for sign, e in (('-', 'lo'), ('+', 'hi')))} from e")(flagship)


# The worked examples, as trees of their own


def _example(spark: SparkSession, edges: list[tuple]) -> DataFrame:
    """edges: (id, parent, tag)"""
    up, tag = {i: p for i, p, _ in edges}, {i: t for i, _, t in edges}
    rows = []
    for i in up:
        chain = [i]
        while up[chain[0]] is not None:
            chain.insert(0, up[chain[0]])
        rows.append((i, tag[i], chain, [tag[c] for c in chain]))
    return nodes_of(spark.createDataFrame(rows, "node_id long, tag string, anc array<long>, anc_tags array<string>"))


@query("example_auction", f"{USERS}, {_EVENTS} select parent_id as host, (p * e)::bigint as regular, e::bigint as existential from u where p > 0 and e > 0")
def example_auction(spark: SparkSession, d: str) -> DataFrame:
    """Each user as an auction, purchases as bidders and errors as items: pairs, and items that have a bidder."""
    t = tree(spark, d, "users")
    pairs = match.count_regular(t.withColumn("host", F.col("node_id")), parse_twig("//user[purchase][error]"), by=["host"]).select("host", F.col("answer").cast("long").alias("regular"))
    items = match.match_existential(t, parse_twig("//user[purchase]/error", "existential")).groupBy(F.col("parent_id").alias("host")).agg(F.count("*").alias("existential"))
    return pairs.join(items, "host")


@query(
    "example_unbiased",
    """with s as (select o_orderstatus as s, count(*) filter (o_orderpriority = '1-URGENT')::double as c, count(*) filter (o_orderpriority = '5-LOW')::double as d from orders group by 1), k as (select count(*)::double as n from s)
select round(sum(p.c * q.d * case when p.s = q.s then n / (n - 1) else n / (n - 2) end), 4) as est from s l, s p, s q, k where p.s <> l.s and q.s <> l.s group by l.s""",
)
def example_unbiased(spark: SparkSession, d: str) -> DataFrame:
    """The statuses of orders as subtrees, of which all but one are drawn: the estimates of all draws for pairs of an
    urgent and a low order, in one subtree or two. Their mean is the true size."""
    o = read(spark, d, "orders").where("o_orderstatus is not null")
    status, tag = F.dense_rank().over(Window.orderBy("s")), F.when(F.col("o_orderpriority") == "1-URGENT", "c").when(F.col("o_orderpriority") == "5-LOW", "d").otherwise("e")
    found = o.select(F.col("o_orderstatus").alias("s")).distinct().withColumn("top", status.cast("long"))
    top, key = F.col("top"), relational.node_key("order", F.col("o_orderkey"))
    low = o.join(F.broadcast(found), F.col("o_orderstatus") == F.col("s")).select(key.alias("node_id"), tag.alias("tag"), F.array(F.lit(0).cast("long"), top, key).alias("anc"), F.array(F.lit("a"), F.lit("b"), tag).alias("anc_tags"))
    mid = found.select(top.alias("node_id"), F.lit("b").alias("tag"), F.array(F.lit(0).cast("long"), top).alias("anc"), F.array(F.lit("a"), F.lit("b")).alias("anc_tags"))
    t = relational.unite(_example(spark, [(0, None, "a")]), mid, low)
    n = found.count()
    plan = Plan(Decimal(1), (Group(0, "b", 1, n, n - 1, ("/a/b",)),), ())
    out = None
    for left in range(1, n + 1):
        drawn = t.withColumn("group_root", F.get("anc", F.lit(1))).where(~F.coalesce(F.col("group_root") == left, F.lit(False))).withColumn("gid", F.when(F.col("level") > 0, 0).cast("int"))
        spans = estimate.span_counts(SampleTree(drawn, plan, 0), parse_twig("//a[.//c][.//d]"))
        row = spans.agg(F.round(F.coalesce(F.sum(F.col("y") * S.binomial_ratio(n, n - 1, F.col("i"))), F.lit(0.0)), 4).alias("est"))
        out = row if out is None else out.unionByName(row)
    return out


@query("example_loop", "select false as before, true as after")
def example_loop(spark: SparkSession, d: str) -> DataFrame:
    """Merging clusters of a recursive tag makes a cycle where the stable summary has none."""
    stable = cluster.build_stable(_example(spark, [(0, None, "r"), (1, 0, "a"), (2, 1, "b"), (3, 2, "a"), (4, 3, "b"), (5, 0, "a")]))
    return spark.createDataFrame([(cluster.has_cycle(stable), cluster.has_cycle(cluster.compress(stable, 0)))], "before boolean, after boolean")
