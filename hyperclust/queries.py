"""Queries over the given tables for the methods, measures and operators, and their SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from hyperclust.functions.nnls import nnls_df
from hyperclust.hypergraph import Hypergraph, word_hypergraph, word_rows
from hyperclust.operators import coarsen as co
from hyperclust.operators import cut as cuts
from hyperclust.operators import kernel as ke
from hyperclust.operators import measures as me
from hyperclust.operators import supervision as su
from hyperclust.operators import views as vi
from hyperclust.operators.joint import JointModel, gram_of, hard_assign, start_from
from hyperclust.operators.multilevel import multilevel_cut
from hyperclust.plans.materialize import cut
from hyperclust.sources.planted import planted
from hyperclust.sources.tables import load

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLE_SQL: dict[str, str] = {}


def query(sql: str | None = None) -> Callable[[Query], Query]:
    def add(f: Query) -> Query:
        QUERIES[f.__name__] = f
        if sql is not None:
            ORACLE_SQL[f.__name__] = sql
        return f

    return add


def r6(column) -> F.Column:
    return F.round(column, 6)


def baskets(spark: SparkSession, d: str) -> Hypergraph:
    return Hypergraph.from_incidence(load(spark, d, "lineitem"), "l_orderkey", "l_partkey")


def words(spark: SparkSession, d: str) -> Hypergraph:
    return word_hypergraph(load(spark, d, "documents"))


def by_type(spark: SparkSession, d: str) -> DataFrame:
    """Parts by the modulus of their key: a fixed partition into six."""
    return load(spark, d, "part").select(F.col("p_partkey").alias("v"), F.pmod("p_partkey", F.lit(6)).cast("int").alias("c"))


def languages(spark: SparkSession, d: str) -> DataFrame:
    code = sum((F.when(F.col("lang") == name, number).otherwise(0) for number, name in enumerate(("de", "en", "es", "fr"))), F.lit(0))
    return load(spark, d, "documents").select(F.col("doc_id").alias("v"), code.cast("int").alias("c"))


BASKETS = """
inc0 AS (SELECT DISTINCT l_orderkey AS e, l_partkey AS v FROM lineitem),
es AS (SELECT e, 1e0 AS f, CAST(count(*) AS DOUBLE) AS size FROM inc0 GROUP BY e HAVING count(*) >= 2),
inc AS (SELECT inc0.e, inc0.v, 1e0 AS a FROM inc0 JOIN es ON inc0.e = es.e),
vd AS (SELECT inc.v, sum(es.f * inc.a) AS deg FROM inc JOIN es ON inc.e = es.e GROUP BY inc.v)"""
WORDS = """
tok AS (SELECT DISTINCT doc_id AS v, unnest(regexp_split_to_array(lower(text), '[^\\p{L}]+')) AS e FROM documents),
inc0 AS (SELECT v, e FROM tok WHERE e <> ''),
es AS (SELECT e, 1e0 AS f, CAST(count(*) AS DOUBLE) AS size FROM inc0 GROUP BY e HAVING count(*) BETWEEN 2 AND 50),
inc AS (SELECT inc0.e, inc0.v, 1e0 AS a FROM inc0 JOIN es ON inc0.e = es.e),
vd AS (SELECT inc.v, sum(es.f * inc.a) AS deg FROM inc JOIN es ON inc.e = es.e GROUP BY inc.v)"""
TYPE = "asg AS (SELECT p_partkey AS v, CAST(p_partkey % 6 AS INTEGER) AS c FROM part)"
LANG = "asg AS (SELECT doc_id AS v, CAST(CASE lang WHEN 'de' THEN 0 WHEN 'en' THEN 1 WHEN 'es' THEN 2 ELSE 3 END AS INTEGER) AS c FROM documents)"
STATS = """
cnt AS (SELECT inc.e, asg.c, sum(inc.a) AS cnt FROM inc JOIN asg ON inc.v = asg.v GROUP BY inc.e, asg.c),
inner_ AS (SELECT c, sum(f * cnt * (size - cnt) / size) AS hcut, sum(f * cnt * cnt / size) AS within FROM cnt JOIN es ON cnt.e = es.e GROUP BY c),
vol AS (SELECT asg.c, sum(deg) AS vol FROM vd JOIN asg ON vd.v = asg.v GROUP BY asg.c),
st AS (SELECT inner_.c, hcut, within, vol FROM inner_ JOIN vol ON inner_.c = vol.c)"""
PAIRS = """
rel AS (SELECT x.v AS i, y.v AS j, sum(es.f * x.a * y.a / es.size) AS w FROM inc x JOIN inc y ON x.e = y.e JOIN es ON x.e = es.e GROUP BY x.v, y.v)"""
LINKS = """
lnk AS (SELECT inc.v, cnt.c, sum(inc.a * es.f * cnt.cnt / es.size) AS link FROM inc JOIN cnt ON inc.e = cnt.e JOIN es ON inc.e = es.e GROUP BY inc.v, cnt.c),
dist AS (SELECT v.v, st.c, st.within / (st.vol * st.vol) - 2 * coalesce(lnk.link, 0) / (v.deg * st.vol) AS dist
  FROM vd v CROSS JOIN st LEFT JOIN lnk ON lnk.v = v.v AND lnk.c = st.c)"""


# -- hypergraphs


@query(f"WITH {BASKETS} SELECT e, v, a FROM inc")
def basket_incidence(spark, d):
    return baskets(spark, d).incidence


@query(f"WITH {BASKETS} SELECT v, deg FROM vd")
def basket_vertex_degree(spark, d):
    return baskets(spark, d).vertex_degree()


@query(f"WITH {BASKETS} SELECT e, size FROM es")
def basket_edge_size(spark, d):
    return baskets(spark, d).edge_size()


@query("""WITH inc0 AS (SELECT DISTINCT l_orderkey AS e, l_partkey AS v FROM lineitem),
es AS (SELECT e FROM inc0 GROUP BY e HAVING count(*) >= 2)
SELECT inc0.v, round(sum(o_totalprice), 2) AS deg FROM inc0 JOIN es ON inc0.e = es.e JOIN orders ON o_orderkey = inc0.e WHERE o_totalprice > 0 GROUP BY inc0.v""")
def basket_weighted_degree(spark, d):
    price = load(spark, d, "orders").select(F.col("o_orderkey").alias("e"), F.col("o_totalprice").alias("f"))
    hg = Hypergraph.from_incidence(load(spark, d, "lineitem"), "l_orderkey", "l_partkey", weight=price)
    return hg.vertices.select("v", F.round("deg", 2).alias("deg"))


@query(f"WITH {WORDS} SELECT e AS word, CAST(size AS BIGINT) AS df FROM es")
def word_edges_band(spark, d):
    return word_rows(load(spark, d, "documents")).groupBy("word").agg(F.count(F.lit(1)).alias("df"))


@query("""WITH t AS (SELECT l_orderkey AS e, list(DISTINCT l_partkey) AS m FROM lineitem GROUP BY l_orderkey), u AS (SELECT e, unnest(m) AS v FROM t WHERE len(m) >= 2)
SELECT e, v, 1e0 AS a FROM u""")
def edges_from_sets(spark, d):
    sets = load(spark, d, "lineitem").groupBy("l_orderkey").agg(F.collect_set("l_partkey").alias("members"))
    return Hypergraph.from_sets(sets, "l_orderkey", "members").incidence


@query("""WITH k AS (SELECT user_id, ts, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k FROM events),
o AS (SELECT *, CASE WHEN epoch(ts)::BIGINT - lag(epoch(ts)::BIGINT) OVER (PARTITION BY user_id ORDER BY ts, k) <= 21600 THEN 0 ELSE 1 END AS op FROM k),
s AS (SELECT user_id * 1000000 + sum(op) OVER (PARTITION BY user_id ORDER BY ts, k ROWS UNBOUNDED PRECEDING) AS e, k AS v FROM o),
x AS (SELECT DISTINCT CAST(e AS BIGINT) AS e, v FROM s), g AS (SELECT e FROM x GROUP BY e HAVING count(*) >= 2)
SELECT x.e, x.v, 1e0 AS a FROM x JOIN g ON x.e = g.e""")
def session_edges_gap(spark, d):
    events = load(spark, d, "events").select("user_id", "ts", F.get_json_object("props", "$.k").cast("long").alias("k"))
    return Hypergraph.from_sessions(events, "user_id", "ts", "k", 21600).incidence


@query("""WITH x AS (SELECT DISTINCT user_id * 100000 + date_diff('day', DATE '1970-01-01', CAST(ts AS DATE)) AS e, CAST(json_extract_string(props, '$.k') AS BIGINT) AS v FROM events),
g AS (SELECT e, count(*) AS n FROM x GROUP BY e HAVING count(*) >= 2) SELECT e, CAST(n AS DOUBLE) AS size FROM g""")
def user_day_edges(spark, d):
    rows = load(spark, d, "events").select(
        (F.col("user_id") * 100000 + F.datediff(F.to_date("ts"), F.lit("1970-01-01").cast("date"))).alias("e"), F.get_json_object("props", "$.k").cast("long").alias("v")
    )
    return Hypergraph.from_incidence(rows, "e", "v").edge_size()


@query("""WITH o AS (SELECT o_orderkey AS src, lag(o_orderkey) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey) AS dst FROM orders),
l AS (SELECT src AS e, dst AS v FROM o WHERE dst IS NOT NULL), x AS (SELECT e, v FROM l UNION SELECT e, e FROM l) SELECT e, v, 1e0 AS a FROM x""")
def neighbourhood_edges(spark, d):
    return Hypergraph.from_neighbourhoods(_previous_orders(spark, d), "src", "dst").incidence


def _previous_orders(spark, d):
    before = F.lag("o_orderkey").over(Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey"))
    return load(spark, d, "orders").select(F.col("o_orderkey").alias("src"), before.alias("dst")).where("dst is not null")


@query(f"WITH {BASKETS} SELECT v AS e, sum(a) AS size FROM inc GROUP BY v")
def dual_swap(spark, d):
    return baskets(spark, d).dual().edge_size()


@query(f"""WITH {BASKETS} SELECT (SELECT count(*) FROM es) AS edges, (SELECT count(*) FROM inc) AS incidences, (SELECT max(size) FROM es) AS largest_edge,
round((SELECT avg(size) FROM es), 6) AS mean_size, (SELECT count(*) FROM vd) AS vertices, (SELECT max(deg) FROM vd) AS largest_degree""")
def hypergraph_profile(spark, d):
    return baskets(spark, d).profile().withColumn("mean_size", r6("mean_size"))


@query("SELECT * FROM (VALUES ('edge_below_two', 0::BIGINT), ('weight_not_positive', 0), ('vertex_uncovered', 0), ('incidence_without_edge', 0)) t(rule, n)")
def validate_report(spark, d):
    return baskets(spark, d).validate()


@query(f"WITH {BASKETS} SELECT size, count(*) AS n FROM es GROUP BY size")
def size_histogram(spark, d):
    return baskets(spark, d).edges.groupBy("size").agg(F.count(F.lit(1)).alias("n"))


@query(f"WITH {BASKETS} SELECT round(quantile_cont(deg, 0.25), 6) AS q25, round(quantile_cont(deg, 0.5), 6) AS q50, round(quantile_cont(deg, 0.75), 6) AS q75 FROM vd")
def degree_quantiles_exact(spark, d):
    q = lambda p: r6(F.percentile("deg", F.lit(p)))
    return baskets(spark, d).vertices.agg(q(0.25).alias("q25"), q(0.5).alias("q50"), q(0.75).alias("q75"))


# -- cuts


@query(f"WITH {BASKETS}, {TYPE}, {STATS} SELECT cnt.e, cnt.c FROM cnt JOIN es ON cnt.e = es.e WHERE cnt < size")
def boundary_edges(spark, d):
    return cuts.boundary(baskets(spark, d), by_type(spark, d))


@query(f"WITH {BASKETS}, {TYPE}, {STATS} SELECT c, round(hcut, 6) AS hcut FROM st")
def hcut_by_cluster(spark, d):
    return cuts.hcut(baskets(spark, d), by_type(spark, d)).select("c", r6("hcut").alias("hcut"))


@query(f"WITH {BASKETS}, {TYPE}, {STATS} SELECT c, round(vol, 6) AS vol FROM st")
def volume_by_cluster(spark, d):
    return cuts.volume(baskets(spark, d), by_type(spark, d)).select("c", r6("vol").alias("vol"))


@query(f"WITH {BASKETS}, {TYPE}, {STATS} SELECT round(sum(hcut / vol), 6) AS hncut FROM st")
def hncut_type_partition(spark, d):
    return cuts.hncut(baskets(spark, d).saved("baskets"), by_type(spark, d)).select(r6("hncut").alias("hncut"))


@query(f"WITH {WORDS}, {LANG}, {STATS} SELECT round(sum(hcut / vol), 6) AS hncut FROM st")
def hncut_lang_partition(spark, d):
    return cuts.hncut(words(spark, d).saved("documents"), languages(spark, d)).select(r6("hncut").alias("hncut"))


@query(f"WITH {BASKETS}, {TYPE}, {STATS} SELECT round(sum(within / vol), 6) AS trace FROM st")
def hncut_trace_form(spark, d):
    return cuts.hncut_trace(baskets(spark, d), by_type(spark, d)).select(r6("trace").alias("trace"))


@query(f"WITH {BASKETS}, {TYPE}, {STATS} SELECT c, round(within, 6) AS within FROM st")
def within_weight(spark, d):
    return cuts.cluster_stats(baskets(spark, d), by_type(spark, d)).select("c", r6("within").alias("within"))


@query(f"WITH {BASKETS}, {TYPE} SELECT asg.c, count(*) AS n FROM vd JOIN asg ON vd.v = asg.v GROUP BY asg.c")
def cluster_size_counts(spark, d):
    return cuts.cluster_sizes(baskets(spark, d).vertices.join(by_type(spark, d), "v"))


# -- relations


@query(f"WITH {BASKETS}, {PAIRS} SELECT i, j, round(w, 6) AS w FROM rel WHERE i <> j")
def vertex_relation_pairs(spark, d):
    return baskets(spark, d).vertex_relation(diag=False).select("i", "j", r6("w").alias("w"))


@query(f"""WITH {BASKETS}, q AS (SELECT x.e AS i, y.e AS j, sum(x.a * y.a / deg) AS w FROM inc x JOIN inc y ON x.v = y.v JOIN vd ON x.v = vd.v GROUP BY x.e, y.e)
SELECT count(*) AS n, round(sum(w), 4) AS total FROM q""")
def edge_relation_pairs(spark, d):
    return baskets(spark, d).edge_relation().agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("w"), 4).alias("total"))


@query(f"WITH {BASKETS}, {PAIRS} SELECT i, j, round(w / sqrt(x.deg * y.deg), 9) AS w FROM rel JOIN vd x ON i = x.v JOIN vd y ON j = y.v WHERE i <= j")
def cut_relation_rows(spark, d):
    return baskets(spark, d).cut_relation().where("i <= j").select("i", "j", F.round("w", 9).alias("w"))


@query(f"WITH {BASKETS}, {PAIRS} SELECT i, round(sum(w), 6) AS s FROM rel GROUP BY i")
def relation_row_sums(spark, d):
    return baskets(spark, d).vertex_relation().groupBy("i").agg(r6(F.sum("w")).alias("s"))


@query(f"WITH {BASKETS}, {PAIRS} SELECT round(max(w / sqrt(x.deg * y.deg)), 6) AS largest FROM rel JOIN vd x ON i = x.v JOIN vd y ON j = y.v")
def relation_max_diagonal(spark, d):
    return baskets(spark, d).max_relation().select(r6("largest").alias("largest"))


@query(f"WITH {BASKETS}, {PAIRS} SELECT round(sqrt(sum(w * w / (x.deg * y.deg))), 6) AS norm FROM rel JOIN vd x ON i = x.v JOIN vd y ON j = y.v")
def relation_fro_norm(spark, d):
    return baskets(spark, d).cut_relation().agg(r6(F.sqrt(F.sum(F.col("w") * F.col("w")))).alias("norm"))


@query(f"WITH {BASKETS}, {PAIRS} SELECT i, j, round(w / (x.deg * y.deg), 9) AS w FROM rel JOIN vd x ON i = x.v JOIN vd y ON j = y.v WHERE i < j")
def kernel_entries(spark, d):
    return baskets(spark, d).kernel_relation().where("i < j").select("i", "j", F.round("w", 9).alias("w"))


@query(f"""WITH {BASKETS}, {TYPE}, {PAIRS}, p AS (SELECT i, c, sum(w / sqrt(x.deg * y.deg)) AS s FROM rel JOIN vd x ON i = x.v JOIN vd y ON j = y.v JOIN asg ON asg.v = j GROUP BY i, c),
g AS (SELECT v, c FROM vd CROSS JOIN (SELECT DISTINCT c FROM asg)) SELECT g.v, g.c, round(coalesce(s, 0), 6) AS x FROM g LEFT JOIN p ON p.i = g.v AND p.c = g.c""")
def matrix_free_product(spark, d):
    hg = baskets(spark, d).saved("baskets")
    start = start_from(by_type(spark, d), hg.vertices, 6, 0.0)
    return hg.apply(start, 6).select("v", F.posexplode("h").alias("c", "x")).select("v", "c", r6("x").alias("x"))


# -- kernel K-Means


@query(f"WITH {BASKETS}, {TYPE}, {STATS}, {LINKS} SELECT v, round(min(dist), 9) AS dist FROM dist GROUP BY v")
def cut_distance_least(spark, d):
    return ke.cut_distance(baskets(spark, d).saved("baskets"), by_type(spark, d)).groupBy("v").agg(F.round(F.min("dist"), 9).alias("dist"))


@query(f"WITH {BASKETS}, {TYPE}, {STATS}, {LINKS} SELECT v, c, round(dist, 9) + 0e0 AS dist FROM dist")
def cut_distance_type(spark, d):
    return ke.cut_distance(baskets(spark, d).saved("baskets"), by_type(spark, d)).select("v", "c", (F.round("dist", 9) + 0.0).alias("dist"))


ORDER_EDGES = """
b0 AS (SELECT DISTINCT l_orderkey AS o, l_partkey AS p FROM lineitem), bs AS (SELECT o FROM b0 GROUP BY o HAVING count(*) >= 2),
inc AS (SELECT p AS e, b0.o AS v, 1e0 AS a FROM b0 JOIN bs ON b0.o = bs.o), es AS (SELECT e, 1e0 AS f, CAST(count(*) AS DOUBLE) AS size FROM inc GROUP BY e),
vd AS (SELECT inc.v, sum(es.f * inc.a) AS deg FROM inc JOIN es ON inc.e = es.e GROUP BY inc.v),
asg AS (SELECT o_orderkey AS v, CAST(o_orderkey % 4 AS INTEGER) AS c FROM orders)"""


@query(f"WITH {ORDER_EDGES}, {STATS}, {LINKS} SELECT v, arg_min(c, struct_pack(a := round(dist, 12), b := c)) AS c FROM dist GROUP BY v")
def hyperedge_kernel_step(spark, d):
    """One step of the clustering of hyperedges: the orders, through the dual."""
    assign = load(spark, d, "orders").select(F.col("o_orderkey").alias("v"), F.pmod("o_orderkey", F.lit(4)).cast("int").alias("c"))
    return ke.kernel_step(baskets(spark, d).dual().saved("orders"), assign, digits=12)


@query(f"WITH {WORDS}, {LANG}, {STATS}, {LINKS} SELECT v, arg_min(c, struct_pack(a := round(dist, 12), b := c)) AS c FROM dist GROUP BY v")
def kernel_step_1(spark, d):
    return ke.kernel_step(words(spark, d).saved("documents"), languages(spark, d), digits=12)


@query(f"""WITH {BASKETS}, {TYPE}, {STATS}, dg AS (SELECT inc.v, sum(f * a * a / size) AS d FROM inc JOIN es ON inc.e = es.e GROUP BY inc.v)
SELECT round((SELECT sum(d / deg) FROM dg JOIN vd ON dg.v = vd.v) - (SELECT sum(within / vol) FROM st), 6) AS objective""")
def kernel_objective_value(spark, d):
    return cuts.kernel_objective(baskets(spark, d).saved("baskets"), by_type(spark, d)).select(r6("objective").alias("objective"))


@query("""SELECT p_partkey AS v, CAST(('0x' || substr(md5('7:' || CAST(p_partkey AS VARCHAR)), 1, 8))::BIGINT % 6 AS INTEGER) AS c FROM part""")
def hashed_start(spark, d):
    return ke.init_assign(load(spark, d, "part").select(F.col("p_partkey").alias("v")), 6, "hash", 7)


# -- coarsening

SCORE = "sc AS (SELECT i, j, round(w * (1 / x.deg + 1 / y.deg), 9) AS score FROM rel JOIN vd x ON i = x.v JOIN vd y ON j = y.v WHERE i <> j)"
BEST = "tp AS (SELECT i, max(score) AS top FROM sc GROUP BY i), bn AS (SELECT sc.i, min(sc.j) AS j FROM sc JOIN tp ON sc.i = tp.i AND score = top GROUP BY sc.i)"
MATES = "mt AS (SELECT x.i AS v, x.j AS mate FROM bn x JOIN bn y ON x.j = y.i AND y.j = x.i WHERE x.i < x.j)"


def _scores(spark, d, hg=None):
    scores = co.merge_scores(baskets(spark, d).saved("baskets") if hg is None else hg)
    return cut(scores.withColumn("score", F.round("score", 9)), "scores")


@query(f"WITH {BASKETS}, {PAIRS}, {SCORE} SELECT i, round(max(score), 6) AS top FROM sc GROUP BY i")
def merge_score_top(spark, d):
    return _scores(spark, d).groupBy("i").agg(r6(F.max("score")).alias("top"))


@query(f"WITH {BASKETS}, {PAIRS}, {SCORE}, {BEST} SELECT i, j FROM bn")
def best_neighbour(spark, d):
    return co.best_neighbour(_scores(spark, d))


@query(f"WITH {BASKETS}, {PAIRS}, {SCORE}, {BEST}, {MATES} SELECT v, mate FROM mt")
def mutual_match_round1(spark, d):
    return co.mutual_pairs(_scores(spark, d))


@query(f"""WITH {BASKETS}, {PAIRS}, {SCORE}, {BEST}, {MATES}, mp AS (SELECT vd.v, coalesce(mt.v, vd.v) AS sv FROM vd LEFT JOIN mt ON vd.v = mt.mate)
SELECT inc.e, mp.sv AS v, sum(inc.a) AS a FROM inc JOIN mp ON inc.v = mp.v GROUP BY inc.e, mp.sv""")
def contract_once(spark, d):
    hg = baskets(spark, d).saved("baskets")
    return co.contract(hg, co.mutual_pairs(_scores(spark, d, hg)))[0].incidence


@query(f"""WITH {BASKETS}, {PAIRS}, {SCORE}, {BEST}, {MATES}, mp AS (SELECT vd.v, coalesce(mt.v, vd.v) AS sv FROM vd LEFT JOIN mt ON vd.v = mt.mate),
asg AS (SELECT v, CAST(sv % 6 AS INTEGER) AS c FROM mp), {STATS} SELECT round(sum(hcut / vol), 6) AS hncut FROM st""")
def contract_cut_preserved(spark, d):
    hg = baskets(spark, d).saved("baskets")
    small, _ = co.contract(hg, cut(co.mutual_pairs(_scores(spark, d, hg)), "mates"))
    small = small.saved("small")
    return cuts.hncut(small, ke.init_assign(small.vertices, 6, "modulo")).select(r6("hncut").alias("hncut"))


@query(f"""WITH {BASKETS}, {PAIRS}, {SCORE}, {BEST}, {MATES} SELECT vd.v, CAST(coalesce(mt.v, vd.v) % 6 AS INTEGER) AS c FROM vd LEFT JOIN mt ON vd.v = mt.mate""")
def project_assign(spark, d):
    hg = baskets(spark, d).saved("baskets")
    small, to = co.contract(hg, cut(co.mutual_pairs(_scores(spark, d, hg)), "mates"))
    return co.project(ke.init_assign(small.vertices, 6, "modulo"), to)


# -- views

TFIDF = """tok AS (SELECT doc_id AS v, unnest(regexp_split_to_array(lower(text), '[^\\p{L}]+')) AS w FROM documents),
tf0 AS (SELECT v, w, count(*) AS tf FROM tok WHERE w <> '' GROUP BY v, w), df AS (SELECT w, count(*) AS df FROM tf0 GROUP BY w HAVING count(*) >= 51),
n AS (SELECT CAST(count(*) AS DOUBLE) AS n FROM documents), tfidf AS (SELECT v, tf0.w, tf * ln(n.n / df) AS x FROM tf0 JOIN df ON tf0.w = df.w CROSS JOIN n WHERE tf * ln(n.n / df) > 0)"""


def _tfidf(spark, d):
    return vi.tfidf_view(load(spark, d, "documents"), "doc_id", "text")


@query(f"WITH {TFIDF} SELECT v, count(*) AS n, round(sum(x), 4) AS total FROM tfidf GROUP BY v")
def tfidf_documents(spark, d):
    return _tfidf(spark, d).groupBy("v").agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("x"), 4).alias("total"))


@query("SELECT DISTINCT l_orderkey AS v, p_brand AS word FROM lineitem JOIN part ON l_partkey = p_partkey")
def keyword_view(spark, d):
    rows = load(spark, d, "lineitem").join(load(spark, d, "part"), F.col("l_partkey") == F.col("p_partkey")).select("l_orderkey", "p_brand")
    view = vi.keyword_view(rows, "l_orderkey", "p_brand")
    names = rows.select(F.xxhash64("p_brand").alias("feature"), F.col("p_brand").alias("word")).distinct()
    return view.join(names, "feature").select("v", "word")


@query("SELECT l_suppkey AS feature, l_partkey AS v, CAST(count(*) AS DOUBLE) AS x FROM lineitem GROUP BY l_suppkey, l_partkey")
def click_bipartite(spark, d):
    return vi.bipartite_view(load(spark, d, "lineitem"), "l_partkey", "l_suppkey")


@query("""WITH o AS (SELECT o_orderkey AS v, lag(o_orderkey) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey) AS feature FROM orders)
SELECT v, feature, 1e0 AS x FROM o WHERE feature IS NOT NULL""")
def order_link_view(spark, d):
    return vi.link_view(_previous_orders(spark, d), "src", "dst")


EMB = "emb AS (SELECT vec_id AS v, unnest(range(64)) AS feature, CAST(unnest(embedding) AS DOUBLE) AS x FROM embeddings)"


@query(f"""WITH {EMB}, s AS (SELECT v, CASE WHEN x > 0 THEN 2 * feature ELSE 2 * feature + 1 END AS feature, abs(x) AS x FROM emb WHERE x <> 0)
SELECT v, CAST(feature AS BIGINT) AS feature, round(x, 6) AS x FROM s""")
def embedding_split_sign(spark, d):
    return vi.array_view(load(spark, d, "embeddings"), "vec_id", "embedding", "split").select("v", "feature", r6("x").alias("x"))


@query(f"""WITH {EMB}, l AS (SELECT feature, min(x) AS low FROM emb GROUP BY feature)
SELECT v, CAST(emb.feature AS BIGINT) AS feature, round(CASE WHEN low < 0 THEN x - low ELSE x END, 6) AS x FROM emb JOIN l ON emb.feature = l.feature""")
def embedding_shift(spark, d):
    return vi.array_view(load(spark, d, "embeddings"), "vec_id", "embedding", "shift").select("v", "feature", r6("x").alias("x"))


@query(f"WITH {TFIDF}, q AS (SELECT v, sqrt(sum(x * x)) AS s FROM tfidf GROUP BY v) SELECT tfidf.v, round(sum(x / s), 6) AS total FROM tfidf JOIN q ON tfidf.v = q.v GROUP BY tfidf.v")
def unit_columns(spark, d):
    return vi.unit_columns(_tfidf(spark, d)).groupBy("v").agg(r6(F.sum("x")).alias("total"))


SUPP = """sp AS (SELECT DISTINCT x.l_partkey AS i, y.l_partkey AS j FROM lineitem x JOIN lineitem y ON x.l_suppkey = y.l_suppkey AND x.l_orderkey = y.l_orderkey AND x.l_partkey <> y.l_partkey),
rs AS (SELECT i, count(*) AS s FROM sp GROUP BY i)"""


def _supplied(spark, d):
    rows = load(spark, d, "lineitem").select("l_suppkey", "l_orderkey", "l_partkey")
    x, y = rows.withColumnRenamed("l_partkey", "i"), rows.withColumnRenamed("l_partkey", "j")
    return vi.relation_view(x.join(y, ["l_suppkey", "l_orderkey"]).where("i <> j").select("i", "j", F.lit(1.0).alias("w")))


@query(f"WITH {SUPP} SELECT sp.i, sp.j, round(1 / sqrt(CAST(x.s * y.s AS DOUBLE)), 6) AS w FROM sp JOIN rs x ON sp.i = x.i JOIN rs y ON sp.j = y.i")
def degree_scaled_relation(spark, d):
    return vi.degree_scale(_supplied(spark, d)).select("i", "j", r6("w").alias("w"))


@query(f"WITH {BASKETS}, {PAIRS} SELECT round(sqrt((SELECT count(*) FROM vd) / sum(w * w / (x.deg * y.deg))), 6) AS scale FROM rel JOIN vd x ON i = x.v JOIN vd y ON j = y.v")
def frobenius_balance(spark, d):
    hg = baskets(spark, d).saved("baskets")
    scale = vi.Relation(hg=hg).balanced(hg.vertices.count()).scale
    return spark.createDataFrame([(round(scale, 6),)], "scale double")


@query(f"""WITH {TFIDF}, {EMB}, a AS (SELECT v, 0 AS view, sum(x * sqrt(0.3e0)) AS t FROM tfidf GROUP BY v),
b AS (SELECT v, 1 AS view, sum(abs(x)) AS t FROM emb GROUP BY v) SELECT v, CAST(view AS INTEGER) AS view, round(t, 4) AS total FROM a UNION ALL SELECT v, CAST(view AS INTEGER), round(t, 4) FROM b""")
def stacked_views(spark, d):
    both = vi.stack_views([_tfidf(spark, d), vi.array_view(load(spark, d, "embeddings"), "vec_id", "embedding", "abs")], [0.3, 1.0])
    return both.groupBy("v", "view").agg(F.round(F.sum("x"), 4).alias("total"))


@query(f"""WITH {BASKETS}, dg AS (SELECT inc.v, sum(f * a * a / size) AS d FROM inc JOIN es ON inc.e = es.e GROUP BY inc.v) SELECT round(0.3e0 * max(d / deg), 6) AS gamma FROM dg JOIN vd ON dg.v = vd.v""")
def coupling_gamma(spark, d):
    return spark.createDataFrame([(round(vi.coupling_weights([vi.Relation(hg=baskets(spark, d))], [0.3])[0], 6),)], "gamma double")


# -- supervision

TRUTH = "tr AS (SELECT doc_id AS v, lang AS t FROM documents)"
SAMPLE = "rk AS (SELECT v, t, row_number() OVER (PARTITION BY t ORDER BY md5('5:' || CAST(v AS VARCHAR)), v) AS r, count(*) OVER (PARTITION BY t) AS n FROM tr), lb AS (SELECT v, t FROM rk WHERE r <= ceil(n * 0.3e0))"
DRAWS = """ix AS (SELECT v, t, row_number() OVER (ORDER BY v) - 1 AS a FROM tr), dr AS (SELECT range AS id,
('0x' || substr(md5('5:0:' || CAST(range AS VARCHAR)), 1, 12))::BIGINT % (SELECT count(*) FROM tr) AS a, ('0x' || substr(md5('5:1:' || CAST(range AS VARCHAR)), 1, 12))::BIGINT % (SELECT count(*) FROM tr) AS b FROM range(800)),
pr AS (SELECT DISTINCT least(x.v, y.v) AS i, greatest(x.v, y.v) AS j, x.t = y.t AS must FROM dr JOIN ix x ON dr.a = x.a JOIN ix y ON dr.b = y.a WHERE x.v <> y.v)"""


def _truth(spark, d):
    return load(spark, d, "documents").select(F.col("doc_id").alias("v"), F.col("lang").alias("t"))


@query(f"WITH {TRUTH}, {SAMPLE} SELECT v, t FROM lb")
def label_sample_30(spark, d):
    return su.sample_labels(_truth(spark, d), 0.3, 5)


@query(f"WITH {TRUTH}, {SAMPLE} SELECT tr.v, lb.v IS NOT NULL AS observed FROM tr LEFT JOIN lb ON tr.v = lb.v")
def label_mask(spark, d):
    truth = _truth(spark, d)
    return su.label_mask(su.sample_labels(truth, 0.3, 5), truth)


@query(f"WITH {TRUTH}, {DRAWS} SELECT i, j, must FROM pr")
def pairs_sample(spark, d):
    return su.sample_pairs(_truth(spark, d), 800, 5)


@query(f"WITH {TRUTH}, {DRAWS} SELECT i, j, must FROM pr UNION ALL SELECT j, i, must FROM pr")
def pairs_expand(spark, d):
    return su.expand_pairs(su.sample_pairs(_truth(spark, d), 800, 5))


@query(f"WITH {TRUTH}, {SAMPLE} SELECT x.t = y.t AS must, count(*) AS n FROM lb x JOIN lb y ON x.v < y.v GROUP BY x.t = y.t")
def must_cannot_counts(spark, d):
    return su.count_pairs_from_labels(su.sample_labels(_truth(spark, d), 0.3, 5))


@query("""WITH l AS (SELECT DISTINCT o_custkey AS v, o_orderpriority AS t FROM orders), n AS (SELECT v, count(*) AS n FROM l GROUP BY v)
SELECT l.v, l.t, round(1 / sqrt(n.n), 6) AS w FROM l JOIN n ON l.v = n.v""")
def label_scale(spark, d):
    """Customers with the priorities of their orders as labels, several each."""
    labels = load(spark, d, "orders").select(F.col("o_custkey").alias("v"), F.col("o_orderpriority").alias("t"))
    return su.scale_labels(labels).select("v", "t", r6("w").alias("w"))


@query(f"""WITH {TRUTH}, {DRAWS}, bo AS (SELECT i, j, CAST(must AS DOUBLE) AS s FROM (SELECT i, j, CAST(must AS INTEGER) AS must FROM pr UNION ALL SELECT j, i, CAST(must AS INTEGER) FROM pr)),
de AS (SELECT i, sum(s) AS d FROM bo GROUP BY i) SELECT bo.i, bo.j, round(CASE WHEN s > 0 THEN s / sqrt(x.d * y.d) ELSE 0 END, 6) AS s FROM bo JOIN de x ON bo.i = x.i JOIN de y ON bo.j = y.i""")
def pair_scale(spark, d):
    return su.scale_pairs(su.sample_pairs(_truth(spark, d), 800, 5)).select("i", "j", r6("s").alias("s"))


# -- joint model, single pieces


@query("""WITH a AS (SELECT doc_id AS v, CASE lang WHEN 'de' THEN 0 WHEN 'en' THEN 1 WHEN 'es' THEN 2 ELSE 3 END AS c FROM documents)
SELECT v, CAST(g AS INTEGER) AS c, CASE WHEN g = a.c THEN 1.5e0 ELSE 0.5e0 END AS x FROM a, (SELECT unnest(range(4)) AS g)""")
def start_membership(spark, d):
    assign = languages(spark, d)
    return start_from(assign, assign, 4).select("v", F.posexplode("h").alias("c", "x"))


@query("SELECT doc_id AS v, CAST(CASE lang WHEN 'de' THEN 0 WHEN 'en' THEN 1 WHEN 'es' THEN 2 ELSE 3 END AS INTEGER) AS c FROM documents")
def argmax_assign(spark, d):
    assign = languages(spark, d)
    return hard_assign(start_from(assign, assign, 4))


@query("""WITH a AS (SELECT CASE lang WHEN 'de' THEN 0 WHEN 'en' THEN 1 WHEN 'es' THEN 2 ELSE 3 END AS c FROM documents), g AS (SELECT unnest(range(4)) AS k)
SELECT CAST(x.k AS INTEGER) AS i, CAST(y.k AS INTEGER) AS j, sum((CASE WHEN c = x.k THEN 1.5e0 ELSE 0.5e0 END) * (CASE WHEN c = y.k THEN 1.5e0 ELSE 0.5e0 END)) AS s FROM a, g x, g y GROUP BY x.k, y.k""")
def gram_of_start(spark, d):
    assign = languages(spark, d)
    g = gram_of(start_from(assign, assign, 4), "h", 4)
    return spark.createDataFrame([(i, j, float(g[i, j])) for i in range(4) for j in range(4)], "i int, j int, s double")


@query("""SELECT doc_id AS v, CAST(g AS INTEGER) AS c, round((CASE WHEN g = (CASE lang WHEN 'de' THEN 0 WHEN 'en' THEN 1 WHEN 'es' THEN 2 ELSE 3 END) THEN 1.5e0 ELSE 0.5e0 END) / 3, 6) AS x
FROM documents, (SELECT unnest(range(4)) AS g)""")
def soft_rows(spark, d):
    from hyperclust.operators.joint import JointResult

    assign = languages(spark, d)
    result = JointResult(start_from(assign, assign, 4), assign, None, None)
    return result.soft().select("v", F.posexplode("h").alias("c", "x")).select("v", "c", r6("x").alias("x"))


# -- baselines, single steps

@query(f"""WITH {BASKETS}, {PAIRS}, s AS (SELECT i, j, w / sqrt(x.deg * y.deg) AS w FROM rel JOIN vd x ON i = x.v JOIN vd y ON j = y.v),
y AS (SELECT v, v % 6 AS c, 1e0 AS y FROM vd WHERE v % 3 = 0), f1 AS (SELECT s.i AS v, c, 0.99e0 * sum(w * y) AS f FROM s JOIN y ON s.j = y.v GROUP BY s.i, c),
g AS (SELECT vd.v, c FROM vd CROSS JOIN (SELECT DISTINCT c FROM y)), h1 AS (SELECT g.v, g.c, coalesce(f1.f, 0) + 0.01e0 * coalesce(y.y, 0) AS f FROM g LEFT JOIN f1 ON f1.v = g.v AND f1.c = g.c LEFT JOIN y ON y.v = g.v AND y.c = g.c)
SELECT v, CAST(c AS INTEGER) AS c, round(f, 6) AS f FROM h1""")
def label_propagation_1step(spark, d):
    hg = baskets(spark, d).saved("baskets")
    marked = hg.vertices.where("v % 3 = 0").select("v", F.pmod("v", F.lit(6)).cast("int").alias("c"))
    hot = F.transform(F.sequence(F.lit(0), F.lit(5)), lambda i: F.when(i == F.col("c"), 1.0).otherwise(0.0))
    start = hg.vertices.join(marked, "v", "left").select("v", F.when(F.col("c").isNull(), F.array(*[F.lit(0.0)] * 6)).otherwise(hot).alias("y"))
    spread = vi.Relation(hg=hg).product(start.select("v", F.col("y").alias("h")), 6)
    step = start.join(spread, "v").select("v", F.zip_with("s", "y", lambda s, y: 0.99 * s + 0.01 * y).alias("f"))
    return step.select("v", F.posexplode("f").alias("c", "f")).where("c % 3 = 0").select("v", "c", r6("f").alias("f"))


@query("""WITH a AS (SELECT doc_id AS v, lang AS x, doc_id % 4 AS y, concat(lang, ':', doc_id % 4) AS cell FROM documents)
SELECT least(p.cell, q.cell) AS one, greatest(p.cell, q.cell) AS two, (CASE WHEN p.x = q.x THEN 0.5e0 ELSE 0 END) + (CASE WHEN p.y = q.y THEN 0.5e0 ELSE 0 END) AS w, count(*) AS n
FROM a p JOIN a q ON p.v < q.v AND (p.x = q.x OR p.y = q.y) GROUP BY 1, 2, 3""")
def coassociation_cells(spark, d):
    """How often all objects meet in two partitions, as pairs of cells of both: the whole relation without its rows."""
    y = F.pmod("doc_id", F.lit(4))
    cells = load(spark, d, "documents").groupBy(F.col("lang").alias("x"), y.alias("y")).agg(F.count(F.lit(1)).alias("n")).withColumn("cell", F.concat("x", F.lit(":"), "y"))
    p, q = (cells.select(*[F.col(c).alias(c + i) for c in cells.columns]) for i in ("1", "2"))
    w = F.when(F.col("x1") == F.col("x2"), 0.5).otherwise(0.0) + F.when(F.col("y1") == F.col("y2"), 0.5).otherwise(0.0)
    n = F.when(F.col("cell1") == F.col("cell2"), F.expr("n1 * (n1 - 1) div 2")).otherwise(F.col("n1") * F.col("n2"))
    met = p.join(q, F.expr("cell1 <= cell2 and (x1 = x2 or y1 = y2)"))
    return met.select(F.col("cell1").alias("one"), F.col("cell2").alias("two"), w.alias("w"), n.alias("n")).where("n > 0")


# -- measures

CONT = "ct AS (SELECT lang AS t, source AS c, count(*) AS n FROM documents GROUP BY lang, source)"


def _contingency(spark, d):
    docs = load(spark, d, "documents")
    return me.contingency(docs.select(F.col("doc_id").alias("v"), F.col("lang").alias("t")), docs.select(F.col("doc_id").alias("v"), F.col("source").alias("c")))


@query(f"WITH {CONT} SELECT t, c, n FROM ct")
def contingency_lang(spark, d):
    return _contingency(spark, d)


QUALITY = "ct AS (SELECT quality AS t, CAST(doc_id % 2 AS INTEGER) AS c, count(*) AS n FROM labels GROUP BY quality, doc_id % 2)"


def _halves(spark, d):
    rows = load(spark, d, "labels")
    return me.contingency(rows.select(F.col("doc_id").alias("v"), F.col("quality").alias("t")), rows.select(F.col("doc_id").alias("v"), F.pmod("doc_id", F.lit(2)).cast("int").alias("c")))


@query(f"""WITH {QUALITY}, s AS (SELECT sum(n) FILTER (t = c) AS same, sum(n) FILTER (t <> c) AS cross_, sum(n) AS al FROM ct) SELECT round(greatest(same, cross_) / CAST(al AS DOUBLE), 6) AS accuracy FROM s""")
def accuracy_best_match(spark, d):
    counts, _, _ = me.table_of(_halves(spark, d))
    return spark.createDataFrame([(round(me.scores(counts)["accuracy"], 6),)], "accuracy double")


@query(f"""WITH {QUALITY}, s AS (SELECT sum(n) FILTER (t = c) AS same, sum(n) FILTER (t <> c) AS cross_ FROM ct), m AS (SELECT CASE WHEN same >= cross_ THEN 0 ELSE 1 END AS flip FROM s),
p AS (SELECT g AS t, (g + flip) % 2 AS c FROM m, (SELECT unnest([0, 1]) AS g)), f AS (SELECT 2e0 * coalesce((SELECT sum(n) FROM ct WHERE ct.t = p.t AND ct.c = p.c), 0) /
((SELECT sum(n) FROM ct WHERE ct.t = p.t) + (SELECT sum(n) FROM ct WHERE ct.c = p.c)) AS f FROM p) SELECT round(avg(f), 6) AS f1 FROM f""")
def macro_f1(spark, d):
    counts, _, _ = me.table_of(_halves(spark, d))
    return spark.createDataFrame([(round(me.scores(counts)["f1"], 6),)], "f1 double")


HALVES = """s AS (SELECT sum(n) FILTER (t = c) AS same, sum(n) FILTER (t <> c) AS cross_ FROM ct), m AS (SELECT CASE WHEN same >= cross_ THEN 0 ELSE 1 END AS flip FROM s),
p AS (SELECT g AS t, (g + flip) % 2 AS c FROM m, (SELECT unnest([0, 1]) AS g)), f AS (SELECT coalesce((SELECT sum(n) FROM ct WHERE ct.t = p.t AND ct.c = p.c), 0) AS hit,
CAST((SELECT sum(n) FROM ct WHERE ct.t = p.t) AS DOUBLE) AS size, CAST((SELECT sum(n) FROM ct WHERE ct.c = p.c) AS DOUBLE) AS held FROM p)"""


@query(f"WITH {QUALITY}, {HALVES} SELECT round(2 * avg(hit / held) * avg(hit / size) / (avg(hit / held) + avg(hit / size)), 6) AS f1 FROM f")
def harmonic_f1(spark, d):
    counts, _, _ = me.table_of(_halves(spark, d))
    return spark.createDataFrame([(round(me.scores(counts, "harmonic")["f1"], 6),)], "f1 double")


@query(f"WITH {QUALITY}, {HALVES} SELECT round(sum(2 * hit / (size + held) * size) / sum(size), 6) AS f1 FROM f")
def weighted_f1(spark, d):
    counts, _, _ = me.table_of(_halves(spark, d))
    return spark.createDataFrame([(round(me.scores(counts, "weighted")["f1"], 6),)], "f1 double")


def _nmi_sql(scale: str) -> str:
    return f"""WITH {CONT}, n AS (SELECT sum(n) AS al FROM ct), t AS (SELECT t, sum(n) AS a FROM ct GROUP BY t), c AS (SELECT c, sum(n) AS b FROM ct GROUP BY c),
i AS (SELECT sum(n / CAST(al AS DOUBLE) * ln(n * CAST(al AS DOUBLE) / (CAST(a AS DOUBLE) * b))) AS i FROM ct JOIN t ON ct.t = t.t JOIN c ON ct.c = c.c, n),
h AS (SELECT -sum(a / CAST(al AS DOUBLE) * ln(a / CAST(al AS DOUBLE))) AS h FROM t, n), g AS (SELECT -sum(b / CAST(al AS DOUBLE) * ln(b / CAST(al AS DOUBLE))) AS g FROM c, n) SELECT round(i / ({scale}), 6) AS nmi FROM i, h, g"""


@query(_nmi_sql("sqrt(h * g)"))
def nmi_sqrt(spark, d):
    return me.nmi_table(_contingency(spark, d)).select(r6("nmi").alias("nmi"))


@query(_nmi_sql("(h + g) / 2"))
def nmi_mean(spark, d):
    return me.nmi_table(_contingency(spark, d), "mean").select(r6("nmi").alias("nmi"))


RUNS = "ru AS (SELECT o_orderpriority AS method, o_orderstatus AS dataset, o_totalprice AS value FROM orders)"


def _runs(spark, d):
    return load(spark, d, "orders").select(F.col("o_orderpriority").alias("method"), F.col("o_orderstatus").alias("dataset"), F.lit("price").alias("metric"), F.col("o_totalprice").alias("value"), F.lit("ok").alias("status"))


@query(f"WITH {RUNS} SELECT method, dataset, 'price' AS metric, round(avg(value), 4) AS mean, round(stddev_samp(value), 4) AS sd, count(*) AS runs FROM ru GROUP BY method, dataset")
def run_summary(spark, d):
    return me.summarize_runs(_runs(spark, d)).withColumns({"mean": F.round("mean", 4), "sd": F.round("sd", 4)})


@query(f"WITH {RUNS}, m AS (SELECT method, dataset, 'price' AS metric, avg(value) AS a FROM ru GROUP BY method, dataset) SELECT method, dataset, metric, round(a, 4) AS mean, CAST(rank() OVER (PARTITION BY dataset ORDER BY a DESC) AS INTEGER) AS rank FROM m")
def method_rank(spark, d):
    return me.rank_methods(_runs(spark, d)).withColumn("mean", F.round("mean", 4))


@query(f"""WITH {RUNS}, m AS (SELECT dataset, avg(value) FILTER (method = '1-URGENT') AS a, avg(value) FILTER (method = '5-LOW') AS b FROM ru GROUP BY dataset)
SELECT 'price' AS metric, round(avg((a - b) / b), 6) AS gain, count(*) AS sets FROM m WHERE a IS NOT NULL AND b <> 0""")
def relative_gain(spark, d):
    return me.mean_gain(_runs(spark, d), "1-URGENT", "5-LOW").withColumn("gain", r6("gain"))


# -- relational operators around the methods


@query("SELECT lang, source, count(*) AS n, sum(n_chars)::BIGINT AS chars FROM documents GROUP BY ROLLUP (lang, source)")
def rollup_scores(spark, d):
    return load(spark, d, "documents").rollup("lang", "source").agg(F.count(F.lit(1)).alias("n"), F.sum("n_chars").alias("chars"))


@query("SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM orders GROUP BY CUBE (o_orderstatus, o_orderpriority)")
def cube_counts(spark, d):
    return load(spark, d, "orders").cube("o_orderstatus", "o_orderpriority").agg(F.count(F.lit(1)).alias("n"))


@query("SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM orders GROUP BY GROUPING SETS ((o_orderstatus), (o_orderpriority), ())")
def grouping_sets_orders(spark, d):
    load(spark, d, "orders").createOrReplaceTempView("orders_for_sets")
    return spark.sql("SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM orders_for_sets GROUP BY GROUPING SETS ((o_orderstatus), (o_orderpriority), ())")


@query("SELECT l_returnflag, count(*) FILTER (l_linestatus = 'F') AS \"F\", count(*) FILTER (l_linestatus = 'O') AS \"O\" FROM lineitem GROUP BY l_returnflag")
def pivot_status(spark, d):
    return load(spark, d, "lineitem").groupBy("l_returnflag").pivot("l_linestatus", ["F", "O"]).agg(F.count(F.lit(1))).na.fill(0)


@query("SELECT p_partkey AS v, 'p_size' AS feature, CAST(p_size AS DOUBLE) AS x FROM part UNION ALL SELECT p_partkey, 'p_retailprice', p_retailprice FROM part")
def unpivot_features(spark, d):
    part = load(spark, d, "part").select(F.col("p_partkey").alias("v"), F.col("p_size").cast("double").alias("p_size"), "p_retailprice")
    return part.unpivot("v", ["p_size", "p_retailprice"], "feature", "x")


@query("""SELECT l.event_id, max(r.event_id) AS before FROM events l LEFT JOIN events r ON r.user_id = l.user_id AND r.event_type = 'purchase' AND (r.ts < l.ts OR (r.ts = l.ts AND r.event_id < l.event_id))
AND NOT EXISTS (SELECT 1 FROM events z WHERE z.user_id = l.user_id AND z.event_type = 'purchase' AND (z.ts < l.ts OR (z.ts = l.ts AND z.event_id < l.event_id)) AND (z.ts > r.ts OR (z.ts = r.ts AND z.event_id > r.event_id))) GROUP BY l.event_id""")
def asof_last_purchase(spark, d):
    """As-of join by one window: the latest purchase before each event."""
    by = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, -1)
    bought = F.last(F.when(F.col("event_type") == "purchase", F.col("event_id")), ignorenulls=True).over(by)
    return load(spark, d, "events").select("event_id", bought.alias("before"))


@query("""SELECT a.event_id AS a, b.event_id AS b FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_id <> b.event_id AND a.event_type = 'click' AND b.event_type = 'purchase'
AND epoch(b.ts) BETWEEN epoch(a.ts) AND epoch(a.ts) + 86400""")
def interval_join_events(spark, d):
    e = load(spark, d, "events").select("event_id", "user_id", "event_type", (F.unix_micros(F.col("ts").cast("timestamp")) / 1e6).alias("s"))
    a = e.where("event_type = 'click'").select(F.col("event_id").alias("a"), "user_id", F.col("s").alias("s_a"))
    b = e.where("event_type = 'purchase'").select(F.col("event_id").alias("b"), "user_id", F.col("s").alias("s_b"))
    return a.join(b, "user_id").where("s_b between s_a and s_a + 86400 and a <> b").select("a", "b")


@query("SELECT doc_id FROM documents WHERE doc_id IN (SELECT doc_id FROM labels)")
def semi_docs_labelled(spark, d):
    return load(spark, d, "documents").select("doc_id").join(load(spark, d, "labels"), "doc_id", "left_semi")


@query("SELECT doc_id FROM documents WHERE doc_id NOT IN (SELECT doc_id FROM labels)")
def anti_docs_unlabelled(spark, d):
    return load(spark, d, "documents").select("doc_id").join(load(spark, d, "labels"), "doc_id", "left_anti")


@query("SELECT l_partkey AS v FROM lineitem WHERE l_returnflag = 'R' INTERSECT SELECT l_partkey FROM lineitem WHERE l_returnflag = 'A'")
def intersect_members(spark, d):
    rows = load(spark, d, "lineitem")
    return rows.where("l_returnflag = 'R'").select(F.col("l_partkey").alias("v")).intersect(rows.where("l_returnflag = 'A'").select("l_partkey"))


@query("SELECT l_suppkey AS v FROM lineitem WHERE l_quantity > 49 EXCEPT SELECT l_suppkey FROM lineitem WHERE l_discount > 0.09")
def except_members(spark, d):
    rows = load(spark, d, "lineitem")
    return rows.where("l_quantity > 49").select(F.col("l_suppkey").alias("v")).subtract(rows.where("l_discount > 0.09").select("l_suppkey"))


@query("SELECT c_nationkey, count(*) AS n FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY c_nationkey ORDER BY n DESC, c_nationkey LIMIT 5")
def topk_nations(spark, d):
    orders, customer = load(spark, d, "orders").select("o_custkey"), load(spark, d, "customer").select("c_custkey", "c_nationkey")
    return orders.join(customer, F.col("o_custkey") == F.col("c_custkey")).groupBy("c_nationkey").agg(F.count(F.lit(1)).alias("n")).orderBy(F.desc("n"), "c_nationkey").limit(5)


@query("""SELECT event_id, round(sum(value) OVER w, 4) AS running, row_number() OVER (PARTITION BY user_id ORDER BY ts, event_id) AS place, ntile(4) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS quarter
FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING)""")
def window_frames_events(spark, d):
    by = Window.partitionBy("user_id").orderBy("ts", "event_id")
    running = F.round(F.sum("value").over(by.rowsBetween(Window.unboundedPreceding, 0)), 4)
    return load(spark, d, "events").select("event_id", running.alias("running"), F.row_number().over(by).alias("place"), F.ntile(4).over(by).alias("quarter"))


@query("SELECT p.p_partkey AS v, count(*) AS n FROM part p JOIN part q ON q.p_retailprice BETWEEN p.p_retailprice - 1 AND p.p_retailprice + 1 GROUP BY p.p_partkey")
def range_join_price(spark, d):
    """Range join of distinct prices through bands as wide as the range: equal keys, then the exact test; the parts of a price are counted once."""
    part = load(spark, d, "part").select(F.col("p_partkey").alias("v"), F.col("p_retailprice").alias("x"))
    prices = cut(part.groupBy("x").agg(F.count(F.lit(1)).alias("m")), "prices")
    band = F.floor(F.col("x") / 2)
    p = prices.select("x", F.explode(F.array(band - 1, band, band + 1)).alias("band"))
    q = prices.select(F.col("x").alias("y"), "m", band.alias("band"))
    near = p.join(q, "band").where("y between x - 1 and x + 1").groupBy("x").agg(F.sum("m").alias("n"))
    held = part.groupBy("v", "x").agg(F.count(F.lit(1)).alias("rows"))
    return held.join(near, "x").groupBy("v").agg(F.sum(F.col("rows") * F.col("n")).alias("n"))


@query("SELECT CAST(json_extract_string(props, '$.k') AS BIGINT) AS k, count(*) AS n FROM events GROUP BY 1")
def json_key_counts(spark, d):
    return load(spark, d, "events").groupBy(F.get_json_object("props", "$.k").cast("long").alias("k")).agg(F.count(F.lit(1)).alias("n"))


@query("SELECT regexp_extract(url, '^[a-z]+://([^/]+)', 1) AS host, count(*) AS n FROM pages GROUP BY 1")
def string_page_host(spark, d):
    return load(spark, d, "pages").groupBy(F.regexp_extract("url", r"^[a-z]+://([^/]+)", 1).alias("host")).agg(F.count(F.lit(1)).alias("n"))


@query("SELECT CAST(hour(ts) AS INTEGER) AS h, CAST(dayofweek(ts) + 1 AS INTEGER) AS dow, count(*) AS n FROM events GROUP BY 1, 2")
def date_parts_events(spark, d):
    return load(spark, d, "events").groupBy(F.hour("ts").alias("h"), F.dayofweek("ts").alias("dow")).agg(F.count(F.lit(1)).alias("n"))


@query("SELECT l_orderkey AS e, list_sort(list(DISTINCT l_partkey))[1] AS first, len(list(DISTINCT l_partkey)) AS n FROM lineitem GROUP BY l_orderkey")
def array_functions(spark, d):
    sets = load(spark, d, "lineitem").groupBy(F.col("l_orderkey").alias("e")).agg(F.sort_array(F.collect_set("l_partkey")).alias("m"))
    return sets.select("e", F.element_at("m", 1).alias("first"), F.size("m").cast("long").alias("n"))


# -- whole methods: rows only


@query(f"WITH {WORDS} SELECT count(*) AS vertices, 4 AS clusters, true AS value_is_its_cut, true AS within_a_hundredth_of_languages, true AS no_level_rises FROM vd")
def multilevel_cut_documents(spark, d):
    """The whole method: it covers all vertices, its value is its partition's cut, no level makes it worse, and it is within a hundredth of the languages' cut, which tells the texts apart."""
    hg = words(spark, d).saved("documents")
    found = multilevel_cut(hg, 4, ready=True)
    assign = cut(found.assign, "found")
    value, known = cuts.cut_value(hg, assign), cuts.cut_value(hg, languages(spark, d))
    sizes = cuts.cluster_sizes(assign).agg(F.sum("n").alias("vertices"), F.count(F.lit(1)).cast("int").alias("clusters"))
    return sizes.select(
        "vertices", "clusters", F.lit(abs(value - found.hncut) < 1e-6).alias("value_is_its_cut"), F.lit(value <= 1.01 * known).alias("within_a_hundredth_of_languages"),
        F.lit(all(after <= before + 1e-9 for _, _, before, after in found.trace)).alias("no_level_rises"),
    )


@query()
def multilevel_cut_baskets(spark, d):
    found = multilevel_cut(baskets(spark, d), 6)
    return spark.createDataFrame([(i, n, b, a) for i, n, b, a in found.trace], "level int, vertices long, before double, after double")


@query()
def joint_documents_labels(spark, d):
    from hyperclust.experiments import documents_bundle, run_method

    return spark.createDataFrame(run_method(documents_bundle(spark, d), "joint_p", 0, 0), "method string, dataset string, mask int, run int, metric string, value double, seconds double, status string")


@query()
def joint_planted_pairs(spark, d):
    hg, truth, view = planted(spark, 4, 300, 600, 4, 1)
    hg = hg.saved()
    result = JointModel(4).fit([view], [vi.Relation(hg=hg)], pairs=su.sample_pairs(truth, 300, 1), objects=truth.select("v"))
    return me.contingency(truth, result.assign)


@query(f"WITH {BASKETS} SELECT v, true AS feasible, true AS stationary FROM vd")
def nnls_of_links(spark, d):
    """Nonnegative least squares for each vertex, held against its optimality conditions: x >= 0, gradient >= 0, and 0 where x > 0."""
    hg = baskets(spark, d).saved("baskets")
    start = start_from(by_type(spark, d), hg.vertices, 6, 0.5)
    gram = gram_of(start, "h", 6)
    rhs = hg.apply(start, 6).select("v", F.col("h").alias("r"))
    solved = nnls_df(rhs, gram).withColumnRenamed("h", "x").join(rhs, "v")
    gradient = F.array(*[sum((F.col("x")[j] * float(gram[i, j]) for j in range(6)), F.lit(0.0)) - F.col("r")[i] for i in range(6)])
    slack = F.zip_with("x", "g", lambda x, g: (g >= -1e-6) & (F.abs(x * g) <= 1e-6))
    return solved.withColumn("g", gradient).select("v", F.forall("x", lambda x: x >= 0).alias("feasible"), F.forall(slack, lambda ok: ok).alias("stationary"))


# -- comparison methods on a small planted set: rows only


def _compared(method: str, **options) -> Query:
    def run(spark: SparkSession, d: str) -> DataFrame:
        from hyperclust.experiments import RUNS_SCHEMA, planted_bundle, run_method

        return spark.createDataFrame(run_method(planted_bundle(spark, 3, 150, 300, 4, 1), method, 0, 0, **options), RUNS_SCHEMA)

    run.__name__ = f"planted_{method}"
    return run


for _method, _options in (
    ("balanced_multilevel", {}), ("spectral_hypergraph", {}), ("large_edge_cluster", {}), ("spectral_ensemble", {}), ("max_margin_pairs", {"pairs": 300}),
    ("pair_completion", {"pairs": 300}), ("label_propagation", {}), ("partition_level", {}), ("tensor_community", {}), ("local_structure_multiview", {}), ("link_content", {}), ("joint_nmf", {}),
):
    query()(_compared(_method, **_options))


# -- comparison methods on the whole given tables, by default options: rows only


def _on_tables(bundle: str, method: str) -> Query:
    def run(spark: SparkSession, d: str) -> DataFrame:
        from hyperclust import experiments

        return spark.createDataFrame(experiments.run_method(getattr(experiments, f"{bundle}_bundle")(spark, d), method, 0, 0), experiments.RUNS_SCHEMA)

    run.__name__ = f"{bundle}_{method}"
    return run


for _bundle, _method in (
    ("documents", "balanced_multilevel"), ("documents", "spectral_hypergraph"), ("documents", "label_propagation"), ("documents", "partition_level"),
    ("baskets", "joint_nmf"), ("vectors", "joint_s"), ("orders", "link_content"),
):
    query()(_on_tables(_bundle, _method))
