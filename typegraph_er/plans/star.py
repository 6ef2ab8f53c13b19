"""Registered queries on master data: every update and cost of the method, one at a time."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..baselines import searches
from ..functions import similarity
from ..model import SolveConfig, SummaryGraph, TypedGraph, label_id
from ..operators import costs, decode, objective, search, simgraph, solve, updates
from ..operators.scratch import cut
from ..operators.solve import init_state
from ..workloads import table

CFG = SolveConfig()


def graph(spark: SparkSession, sf_dir: str) -> TypedGraph:
    """Four types: customer, nation, region, segment; no edge joins region and segment. Nations alike by common regions."""
    c, n, r = (table(spark, sf_dir, x) for x in ("customer", "nation", "region"))
    v = c.select(F.lit("customer").alias("vtype"), F.col("c_custkey").cast("long").alias("vid"), F.col("c_name").alias("label"))
    v = v.unionByName(n.select(F.lit("nation").alias("vtype"), F.col("n_nationkey").cast("long").alias("vid"), F.col("n_name").alias("label")))
    v = v.unionByName(r.select(F.lit("region").alias("vtype"), F.col("r_regionkey").cast("long").alias("vid"), F.col("r_name").alias("label")))
    v = v.unionByName(c.select(F.lit("segment").alias("vtype"), label_id(F.col("c_mktsegment")).alias("vid"), F.col("c_mktsegment").alias("label")).distinct())

    def edges(df, t, x, u, y):
        return df.select(F.lit(t).alias("t"), F.col(x).cast("long").alias("x"), F.lit(u).alias("u"), y.cast("long").alias("y"), F.lit(1.0).alias("w"))

    e = edges(c, "customer", "c_custkey", "nation", F.col("c_nationkey")).unionByName(edges(c, "customer", "c_custkey", "segment", label_id(F.col("c_mktsegment"))))
    e = e.unionByName(edges(n, "nation", "n_nationkey", "region", F.col("n_regionkey")))
    g = TypedGraph(("customer", "nation", "region", "segment"), v, e)
    return g.with_similarity("nation", simgraph.weighted_common_neighbours(g, "nation", None))


def start(spark: SparkSession, sf_dir: str) -> tuple[TypedGraph, SummaryGraph]:
    g = graph(spark, sf_dir)
    return g, init_state(g, CFG)


def r6(c: str):
    return F.round(c, 6).alias(c)


def w18_star_graph(spark, sf_dir) -> DataFrame:
    return graph(spark, sf_dir).edges


def m17_start(spark, sf_dir) -> DataFrame:
    return start(spark, sf_dir)[1].member.select("t", "x", "c", r6("v"))


def m10_start_links(spark, sf_dir) -> DataFrame:
    return start(spark, sf_dir)[1].superlinks.select("t", "c", "u", "d", r6("w"))


def m8_joint(spark, sf_dir) -> DataFrame:
    return objective.joint(*start(spark, sf_dir)).select(F.round("j_sim", 4).alias("j_sim"), F.round("j_link", 4).alias("j_link"), F.round("j", 4).alias("j"))


def m8a_weighted_joint(spark, sf_dir) -> DataFrame:
    return objective.joint(*start(spark, sf_dir), lam=0.5).select(F.round("j", 4).alias("j"))


def m9_update_nation(spark, sf_dir) -> DataFrame:
    g, s = start(spark, sf_dir)
    return updates.update_members(g, s, "nation", CFG).where("t = 'nation'").select("x", "c", r6("v"))


def m9_forward_nation(spark, sf_dir) -> DataFrame:
    g, s = start(spark, sf_dir)
    return updates.update_members(g, s, "nation", SolveConfig(coupling="forward")).where("t = 'nation'").select("x", "c", r6("v"))


def m10_update_links(spark, sf_dir) -> DataFrame:
    g, s = start(spark, sf_dir)
    return updates.update_links(g, s, CFG).select("t", "c", "u", "d", r6("w"))


def m12_information(spark, sf_dir) -> DataFrame:
    return search.information(start(spark, sf_dir)[1]).select("t", "c", r6("info"), r6("theta"))


def m13_removal_gain(spark, sf_dir) -> DataFrame:
    return search.removal_gain(*start(spark, sf_dir)).select("t", "c", F.round("gain", 5).alias("gain"))


def m14_remove(spark, sf_dir) -> DataFrame:
    g, s = start(spark, sf_dir)
    new, n = search.step(g, s, CFG)
    return new.member.groupBy("t").agg(F.countDistinct("c").alias("p"), F.countDistinct("x").alias("n"))


def m11_sweep(spark, sf_dir) -> DataFrame:
    """Memberships of nations and all super links after one whole sweep."""
    g, s = start(spark, sf_dir)
    new = updates.sweep(g, s, CFG)
    own = new.member.where("t = 'nation'").select(F.lit("member").alias("kind"), "t", F.col("x").alias("a"), F.lit("").alias("u"), F.col("c").alias("b"), r6("v"))
    return own.unionByName(new.superlinks.select(F.lit("link").alias("kind"), "t", F.col("c").alias("a"), "u", F.col("d").alias("b"), F.round("w", 6).alias("v")))


def m15_distributed(spark, sf_dir) -> DataFrame:
    """The trace of the distributed method on master data: objective after each search and its sweeps."""
    g = graph(spark, sf_dir)
    g = TypedGraph(g.types, cut(g.vertices), cut(g.edges), cut(g.similarities()))
    s = solve.summarize(g, SolveConfig(outer=2, inner=2))
    return spark.createDataFrame([(t["round"], t["removed"], t["sweeps"], t["j_sim"], t["j_link"], t["j"]) for t in s.trace], "round int, removed int, sweeps int, j_sim double, j_link double, j double")


P = {"customer": 6, "nation": 5, "region": 3, "segment": 3}


def m16_fixed(spark, sf_dir) -> DataFrame:
    """Memberships after two sweeps from dense ones over few super nodes."""
    g = graph(spark, sf_dir)
    cfg = SolveConfig(inner=2, tol=0.0)
    return solve.summarize_fixed(g, solve.fixed_start(g, P, cfg), cfg).member.select("t", "x", "c", F.round("v", 5).alias("v"))


def m22_combine(spark, sf_dir) -> DataFrame:
    """Two similarities of nations as one: common neighbours, and twice their weighted form."""
    g = graph(spark, sf_dir)
    count = simgraph.common_neighbour_count(g, "nation", None).withColumn("t", F.lit("nation"))
    return similarity.combine([(count, 1.0), (g.similarities(), 2.0)]).select("t", "x", "y", r6("s"))


def m23_assign(spark, sf_dir) -> DataFrame:
    return decode.assign(start(spark, sf_dir)[1].member.withColumn("v", F.round("v", 9)))


def m24_counts(spark, sf_dir) -> DataFrame:
    return decode.entity_counts(m23_assign(spark, sf_dir))


def m25_relations(spark, sf_dir) -> DataFrame:
    s = start(spark, sf_dir)[1]
    return decode.relations(s.superlinks, s.member, "density").select("t", "c", "u", "d", r6("w"))


def m26_zoom(spark, sf_dir) -> DataFrame:
    return decode.zoom(start(spark, sf_dir)[1].member, "nation", 3).select("x", r6("v"))


def m31_refine(spark, sf_dir) -> DataFrame:
    g, s = start(spark, sf_dir)
    return similarity.refine(g.similarities(), s.member, 0.5).select("t", "x", "y", r6("s"))


def o22_top_relations(spark, sf_dir) -> DataFrame:
    return decode.top_relations(start(spark, sf_dir)[1].superlinks.select("t", "c", "u", "d", r6("w")), 20)


def b10_merging(spark, sf_dir) -> DataFrame:
    """Trace of merging nations and what goes with them while the objective falls."""
    return spark.createDataFrame([(t["round"], t["examined"], t["merged"], t["j"]) for t in searches.agglomerative(graph(spark, sf_dir), 2)[1]], "round int, examined long, merged long, j double")


def b11_splitting(spark, sf_dir) -> DataFrame:
    return spark.createDataFrame([(t["round"], t["j"]) for t in searches.splitting(graph(spark, sf_dir), 2)[1]], "round int, j double")


def b12_enumeration(spark, sf_dir) -> DataFrame:
    """Objective of every choice of a few numbers of super nodes."""
    grid = {"customer": [2], "nation": [2, 5], "region": [2], "segment": [2, 3]}
    rows = searches.enumerate_p(graph(spark, sf_dir), grid, SolveConfig(inner=1))
    return spark.createDataFrame([(r["customer"], r["nation"], r["region"], r["segment"], r["j"]) for r in rows], "customer int, nation int, region int, segment int, j double")


def m25_evidence(spark, sf_dir) -> DataFrame:
    return decode.evidence(start(spark, sf_dir)[1].superlinks).select("t", "c", "u", r6("share"))


def w19_costs(spark, sf_dir) -> DataFrame:
    return costs.predict(graph(spark, sf_dir))


def a8_stats(spark, sf_dir) -> DataFrame:
    return costs.graph_stats(graph(spark, sf_dir))


QUERIES = {f.__name__: f for f in (w18_star_graph, m17_start, m10_start_links, m8_joint, m8a_weighted_joint, m9_update_nation, m9_forward_nation, m10_update_links, m12_information, m13_removal_gain, m11_sweep, m14_remove, m15_distributed, m16_fixed, m22_combine, m23_assign, m24_counts, m25_evidence, m25_relations, m26_zoom, m31_refine, o22_top_relations, b10_merging, b11_splitting, b12_enumeration, w19_costs, a8_stats)}

ID = "('0x' || substr(md5({0}), 1, 15))::BIGINT"
SEG = ID.format("c_mktsegment")

BASE = f"""
v AS (SELECT 'customer' t, c_custkey::BIGINT x FROM customer UNION ALL SELECT 'nation', n_nationkey::BIGINT FROM nation
      UNION ALL SELECT 'region', r_regionkey::BIGINT FROM region UNION ALL SELECT DISTINCT 'segment', {SEG} FROM customer),
edges AS (SELECT 'customer' t, c_custkey::BIGINT x, 'nation' u, c_nationkey::BIGINT y, 1.0::DOUBLE w FROM customer
      UNION ALL SELECT 'customer', c_custkey::BIGINT, 'segment', {SEG}, 1.0 FROM customer
      UNION ALL SELECT 'nation', n_nationkey::BIGINT, 'region', n_regionkey::BIGINT, 1.0 FROM nation),
rdeg AS (SELECT n_regionkey r, count(*)::DOUBLE d FROM nation GROUP BY 1),
sims AS (SELECT 'nation' t, a.n_nationkey::BIGINT x, b.n_nationkey::BIGINT y, 1 / ln(d) s FROM nation a JOIN nation b ON a.n_regionkey = b.n_regionkey AND a.n_nationkey <> b.n_nationkey JOIN rdeg ON r = a.n_regionkey WHERE d > 1),
m0 AS (SELECT t, x, x c FROM v UNION SELECT t, x, y FROM sims),
m1 AS (SELECT t, x, c, 0.5::DOUBLE + (((x % 97) * 31 + (c % 97) * 17 + 7) % 97)::DOUBLE / 194 v FROM m0),
member AS (SELECT t, x, c, v / sum(v) OVER (PARTITION BY t, x) v FROM m1),
mass AS (SELECT t, c, sum(v) mass FROM member GROUP BY 1, 2),
mm AS (SELECT e.t, a.c, e.u, b.c d, sum(e.w * a.v * b.v) m FROM edges e JOIN member a ON a.t = e.t AND a.x = e.x JOIN member b ON b.t = e.u AND b.x = e.y GROUP BY 1, 2, 3, 4),
lk AS (SELECT mm.t, mm.c, mm.u, mm.d, m / (a.mass * b.mass) w FROM mm JOIN mass a ON a.t = mm.t AND a.c = mm.c JOIN mass b ON b.t = mm.u AND b.c = mm.d WHERE m > 0),
h AS (SELECT a.t, a.c, b.c d, sum(a.v * b.v) v FROM member a JOIN member b ON a.t = b.t AND a.x = b.x GROUP BY 1, 2, 3),
hlh AS (SELECT l.t, hl.d c, l.u, hr.d d, sum(hl.v * l.w * hr.v) v FROM lk l JOIN h hl ON hl.t = l.t AND hl.c = l.c JOIN h hr ON hr.t = l.u AND hr.c = l.d GROUP BY 1, 2, 3, 4),
deg AS (SELECT t, x, sum(s) deg FROM sims GROUP BY 1, 2),
sidew AS (SELECT t, c, u, d, w FROM lk UNION ALL SELECT u, d, t, c, w FROM lk),
inc AS (SELECT t, x, u, y, w FROM edges UNION ALL SELECT u, y, t, x, w FROM edges)
"""
JSIM = "(SELECT sum(deg * v * v) FROM member JOIN deg USING (t, x)) - (SELECT sum(s * a.v * b.v) FROM sims s JOIN member a ON a.t = s.t AND a.x = s.x JOIN member b ON b.t = s.t AND b.x = s.y AND b.c = a.c)"
JLINK = "(SELECT sum(w * w) FROM edges) - 2 * (SELECT sum(m * w) FROM mm JOIN lk USING (t, c, u, d)) + (SELECT sum(v * w) FROM hlh JOIN lk USING (t, c, u, d))"


def _nation(sides: str, inc: str) -> str:
    return f"""WITH {BASE},
sides AS ({sides}), ninc AS ({inc}),
own AS (SELECT x, c, v FROM member WHERE t = 'nation'),
near AS (SELECT i.x, i.u, b.c d, sum(i.w * b.v) hv FROM ninc i JOIN member b ON b.t = i.u AND b.x = i.y GROUP BY 1, 2, 3),
pull AS (SELECT x, c, sum(n) n FROM (SELECT o.x, o.c, near.hv * s.w n FROM own o JOIN near USING (x) JOIN sides s ON s.c = o.c AND s.u = near.u AND s.d = near.d
         UNION ALL SELECT o.x, o.c, s.s * b.v FROM own o JOIN sims s ON s.x = o.x JOIN own b ON b.x = s.y AND b.c = o.c) GROUP BY 1, 2),
k AS (SELECT a.c, b.c c2, sum(a.w * h.v * b.w) k FROM sides a JOIN h ON h.t = a.u AND h.c = a.d JOIN sides b ON b.u = a.u AND b.d = h.d GROUP BY 1, 2),
push AS (SELECT x, c, sum(r) r FROM (SELECT o.x, o.c, b.v * k.k r FROM own o JOIN own b ON b.x = o.x JOIN k ON k.c = b.c AND k.c2 = o.c
         UNION ALL SELECT o.x, o.c, deg * o.v FROM own o JOIN deg ON deg.t = 'nation' AND deg.x = o.x) GROUP BY 1, 2),
new AS (SELECT o.x, o.c, o.v * sqrt(coalesce(n, 0) / (coalesce(r, 0) + 1e-12)) v FROM own o LEFT JOIN pull USING (x, c) LEFT JOIN push USING (x, c))
SELECT x, c, round(v / sum(v) OVER (PARTITION BY x), 6) v FROM new"""


def _update(t: str, m: str, l: str, out: str) -> str:
    """CTEs up to out: all members, those of type t renewed from memberships m and links l."""
    p = f"{out}_"
    return f"""{p}side AS MATERIALIZED (SELECT c, u, d, w FROM {l} WHERE t = '{t}' UNION ALL SELECT d, t, c, w FROM {l} WHERE u = '{t}'),
{p}own AS MATERIALIZED (SELECT x, c, v FROM {m} WHERE t = '{t}'),
{p}h AS MATERIALIZED (SELECT a.t, a.c, b.c d, sum(a.v * b.v) v FROM {m} a JOIN {m} b ON a.t = b.t AND a.x = b.x WHERE a.t <> '{t}' GROUP BY 1, 2, 3),
{p}near AS MATERIALIZED (SELECT i.x, i.u, b.c d, sum(i.w * b.v) hv FROM inc i JOIN {m} b ON b.t = i.u AND b.x = i.y WHERE i.t = '{t}' GROUP BY 1, 2, 3),
{p}pull AS MATERIALIZED (SELECT x, c, sum(n) n FROM (SELECT o.x, o.c, n.hv * s.w n FROM {p}own o JOIN {p}near n ON n.x = o.x JOIN {p}side s ON s.c = o.c AND s.u = n.u AND s.d = n.d
  UNION ALL SELECT o.x, o.c, s.s * b.v FROM {p}own o JOIN sims s ON s.t = '{t}' AND s.x = o.x JOIN {p}own b ON b.x = s.y AND b.c = o.c) GROUP BY 1, 2),
{p}k AS MATERIALIZED (SELECT a.c, b.c c2, sum(a.w * h.v * b.w) k FROM {p}side a JOIN {p}h h ON h.t = a.u AND h.c = a.d JOIN {p}side b ON b.u = a.u AND b.d = h.d GROUP BY 1, 2),
{p}push AS MATERIALIZED (SELECT x, c, sum(r) r FROM (SELECT o.x, o.c, b.v * k.k r FROM {p}own o JOIN {p}own b ON b.x = o.x JOIN {p}k k ON k.c = b.c AND k.c2 = o.c
  UNION ALL SELECT o.x, o.c, deg * o.v FROM {p}own o JOIN deg ON deg.t = '{t}' AND deg.x = o.x) GROUP BY 1, 2),
{p}new AS MATERIALIZED (SELECT x, c, CASE WHEN coalesce(n, 0) = 0 AND coalesce(r, 0) = 0 THEN v ELSE v * sqrt(coalesce(n, 0) / (coalesce(r, 0) + 1e-12)) END v FROM {p}own LEFT JOIN {p}pull USING (x, c) LEFT JOIN {p}push USING (x, c)),
{out} AS MATERIALIZED (SELECT t, x, c, v FROM {m} WHERE t <> '{t}' UNION ALL SELECT '{t}', x, c, CASE WHEN z > 0 THEN v / z ELSE 0 END FROM (SELECT *, sum(v) OVER (PARTITION BY x) z FROM {p}new))"""


def _sums(m: str, p: str) -> str:
    return f"""{p}m AS MATERIALIZED (SELECT e.t, a.c, e.u, b.c d, sum(e.w * a.v * b.v) m FROM edges e JOIN {m} a ON a.t = e.t AND a.x = e.x JOIN {m} b ON b.t = e.u AND b.x = e.y GROUP BY 1, 2, 3, 4),
{p}h AS MATERIALIZED (SELECT a.t, a.c, b.c d, sum(a.v * b.v) v FROM {m} a JOIN {m} b ON a.t = b.t AND a.x = b.x GROUP BY 1, 2, 3)"""


def _relink(m: str, l: str, out: str) -> str:
    """CTEs up to out: links l renewed from memberships m."""
    p = f"{out}_"
    return f"""{_sums(m, p)},
{p}hlh AS MATERIALIZED (SELECT l.t, hl.d c, l.u, hr.d d, sum(hl.v * l.w * hr.v) v FROM {l} l JOIN {p}h hl ON hl.t = l.t AND hl.c = l.c JOIN {p}h hr ON hr.t = l.u AND hr.c = l.d GROUP BY 1, 2, 3, 4),
{out} AS MATERIALIZED (SELECT t, c, u, d, w FROM (SELECT t, c, u, d, CASE WHEN coalesce(m, 0) = 0 AND coalesce(v, 0) = 0 THEN w ELSE w * sqrt(coalesce(m, 0) / (coalesce(v, 0) + 1e-12)) END w FROM {l} LEFT JOIN {p}m USING (t, c, u, d) LEFT JOIN {p}hlh USING (t, c, u, d)) WHERE w > 0)"""


def _fixed() -> str:
    """Two sweeps over all types from dense memberships."""
    types, m, l = list(P), "f0", "l0"
    many = ", ".join(f"('{t}', {n})" for t, n in P.items())
    out = [
        f"p(t, n) AS (VALUES {many})",
        "d0 AS (SELECT v.t, x, unnest(range(0, n))::BIGINT c FROM v JOIN p USING (t))",
        "d1 AS (SELECT t, x, c, 0.5::DOUBLE + (((x % 97) * 31 + (c % 97) * 17 + 7) % 97)::DOUBLE / 194 v FROM d0)",
        "f0 AS MATERIALIZED (SELECT t, x, c, v / sum(v) OVER (PARTITION BY t, x) v FROM d1)",
        _sums("f0", "f0_"),
        "f0_mass AS (SELECT t, c, sum(v) mass FROM f0 GROUP BY 1, 2)",
        "l0 AS MATERIALIZED (SELECT s.t, s.c, s.u, s.d, s.m / (a.mass * b.mass) w FROM f0_m s JOIN f0_mass a ON a.t = s.t AND a.c = s.c JOIN f0_mass b ON b.t = s.u AND b.c = s.d WHERE s.m > 0)",
    ]
    for k in (1, 2):
        for i, t in enumerate(types):
            out.append(_update(t, m, l, f"f{k}{i}"))
            m = f"f{k}{i}"
        out.append(_relink(m, l, f"l{k}"))
        l = f"l{k}"
    return f"WITH {BASE}, {', '.join(out)} SELECT t, x, c, round(v, 5) v FROM {m}"


_GAIN = """e AS (SELECT t, c, u, d, -2 * w * (coalesce(m, 0) - coalesce(v, 0)) g FROM lk LEFT JOIN mm USING (t, c, u, d) LEFT JOIN hlh USING (t, c, u, d)),
lhl AS (SELECT a.t, a.c, sum(a.w * h.v * b.w) q FROM sidew a JOIN h ON h.t = a.u AND h.c = a.d JOIN sidew b ON b.t = a.t AND b.c = a.c AND b.u = a.u AND b.d = h.d GROUP BY 1, 2),
parts AS (SELECT t, c, sum(deg * v * v) g FROM member JOIN deg USING (t, x) GROUP BY 1, 2
  UNION ALL SELECT s.t, a.c, -sum(s * a.v * b.v) FROM sims s JOIN member a ON a.t = s.t AND a.x = s.x JOIN member b ON b.t = s.t AND b.x = s.y AND b.c = a.c GROUP BY 1, 2
  UNION ALL SELECT t, c, sum(g) FROM e GROUP BY 1, 2 UNION ALL SELECT u, d, sum(g) FROM e GROUP BY 1, 2
  UNION ALL SELECT lhl.t, lhl.c, -h.v * q FROM lhl JOIN h ON h.t = lhl.t AND h.c = lhl.c AND h.d = lhl.c),
gains AS (SELECT t, c, mass info, coalesce(sum(g), 0) gain FROM mass LEFT JOIN parts USING (t, c) GROUP BY 1, 2, 3)"""
_REMOVE = f"""WITH {BASE}, {_GAIN},
able AS MATERIALIZED (SELECT t, c, info FROM gains WHERE (gain >= -1e-4 OR info <= 1e-6) AND t IN (SELECT t FROM gains GROUP BY 1 HAVING count(*) > 1)),
edge AS (SELECT t, list_sort(list(info))[greatest(1, ceil(0.1 * count(*)))::INT] edge FROM able GROUP BY 1),
chosen AS MATERIALIZED (SELECT t, c, info FROM able JOIN edge USING (t) WHERE info <= edge),
held AS (SELECT t, x, c, info FROM member JOIN chosen USING (t, c) WHERE v > 0),
beaten AS (SELECT DISTINCT t, c FROM (SELECT *, row_number() OVER (PARTITION BY t, x ORDER BY info, c) r FROM held) WHERE r > 1),
gone0 AS (SELECT t, c FROM chosen ANTI JOIN beaten USING (t, c)),
after0 AS (SELECT * FROM member ANTI JOIN gone0 USING (t, c)),
lost0 AS (SELECT DISTINCT t, x FROM member ANTI JOIN (SELECT t, x FROM after0 WHERE v > 0) USING (t, x)),
seeds AS (SELECT DISTINCT s.t, s.x, a.c FROM sims s JOIN lost0 USING (t, x) JOIN after0 a ON a.t = s.t AND a.x = s.y),
lost AS (SELECT * FROM lost0 ANTI JOIN seeds USING (t, x)),
spared AS (SELECT DISTINCT t, c FROM (SELECT t, x, c, row_number() OVER (PARTITION BY t, x ORDER BY v DESC, c) r FROM member JOIN lost USING (t, x)) WHERE r = 1),
gone AS (SELECT * FROM gone0 ANTI JOIN spared USING (t, c)),
after AS (SELECT t, x, c FROM member ANTI JOIN gone USING (t, c)),
final AS (SELECT * FROM after UNION ALL SELECT t, x, c FROM seeds ANTI JOIN after USING (t, x))
SELECT t, count(DISTINCT c) p, count(DISTINCT x) n FROM final GROUP BY 1"""
_ASSIGN = "SELECT t, x, c entity FROM (SELECT *, row_number() OVER (PARTITION BY t, x ORDER BY round(v, 9) DESC, c) r FROM member) WHERE r = 1"


SQL = {
    "w18_star_graph": f"WITH {BASE} SELECT * FROM edges",
    "m17_start": f"WITH {BASE} SELECT t, x, c, round(v, 6) v FROM member",
    "m10_start_links": f"WITH {BASE} SELECT t, c, u, d, round(w, 6) w FROM lk",
    "m8_joint": f"WITH {BASE}, j AS (SELECT {JSIM} j_sim, {JLINK} j_link) SELECT round(j_sim, 4) j_sim, round(j_link, 4) j_link, round(j_sim + j_link, 4) j FROM j",
    "m8a_weighted_joint": f"WITH {BASE}, j AS (SELECT {JSIM} j_sim, {JLINK} j_link) SELECT round(0.5 * j_sim + j_link, 4) j FROM j",
    "m9_update_nation": _nation("SELECT c, u, d, w FROM sidew WHERE t = 'nation'", "SELECT x, u, y, w FROM inc WHERE t = 'nation'"),
    "m9_forward_nation": _nation("SELECT c, u, d, w FROM lk WHERE t = 'nation'", "SELECT x, u, y, w FROM edges WHERE t = 'nation'"),
    "m10_update_links": f"WITH {BASE} SELECT t, c, u, d, round(w * sqrt(coalesce(m, 0) / (coalesce(v, 0) + 1e-12)), 6) w FROM lk LEFT JOIN mm USING (t, c, u, d) LEFT JOIN hlh USING (t, c, u, d)",
    "m12_information": f"WITH {BASE} SELECT t, c, round(mass, 6) info, round(min(mass) OVER (PARTITION BY t), 6) theta FROM mass",
    "m13_removal_gain": f"""WITH {BASE},
e AS (SELECT t, c, u, d, -2 * w * (coalesce(m, 0) - coalesce(v, 0)) g FROM lk LEFT JOIN mm USING (t, c, u, d) LEFT JOIN hlh USING (t, c, u, d)),
lhl AS (SELECT a.t, a.c, sum(a.w * h.v * b.w) q FROM sidew a JOIN h ON h.t = a.u AND h.c = a.d JOIN sidew b ON b.t = a.t AND b.c = a.c AND b.u = a.u AND b.d = h.d GROUP BY 1, 2),
parts AS (SELECT t, c, sum(deg * v * v) g FROM member JOIN deg USING (t, x) GROUP BY 1, 2
  UNION ALL SELECT s.t, a.c, -sum(s * a.v * b.v) FROM sims s JOIN member a ON a.t = s.t AND a.x = s.x JOIN member b ON b.t = s.t AND b.x = s.y AND b.c = a.c GROUP BY 1, 2
  UNION ALL SELECT t, c, sum(g) FROM e GROUP BY 1, 2 UNION ALL SELECT u, d, sum(g) FROM e GROUP BY 1, 2
  UNION ALL SELECT lhl.t, lhl.c, -h.v * q FROM lhl JOIN h ON h.t = lhl.t AND h.c = lhl.c AND h.d = lhl.c)
SELECT t, c, round(coalesce(sum(g), 0), 5) gain FROM mass LEFT JOIN parts USING (t, c) GROUP BY 1, 2""",
    "m11_sweep": f"""WITH {BASE}, {_update("nation", "member", "lk", "n1")}, {_relink("n1", "lk", "k1")}
SELECT 'member' kind, t, x a, '' u, c b, round(v, 6) v FROM n1 WHERE t = 'nation' UNION ALL SELECT 'link', t, c, u, d, round(w, 6) FROM k1""",
    "m14_remove": _REMOVE,
    "m16_fixed": _fixed(),
    "m22_combine": f"WITH {BASE} SELECT s.t, s.x, s.y, round(1 + 2 * s.s, 6) s FROM sims s",
    "m23_assign": f"WITH {BASE} {_ASSIGN}",
    "m24_counts": f"WITH {BASE}, a AS ({_ASSIGN}) SELECT t, count(DISTINCT entity) entities FROM a GROUP BY 1",
    "m25_relations": f"WITH {BASE} SELECT lk.t, lk.c, lk.u, lk.d, round(least(w * a.mass * b.mass / greatest(a.mass, b.mass), 1), 6) w FROM lk JOIN mass a ON a.t = lk.t AND a.c = lk.c JOIN mass b ON b.t = lk.u AND b.c = lk.d WHERE w > 0",
    "m26_zoom": f"WITH {BASE} SELECT x, round(v, 6) v FROM member WHERE t = 'nation' AND c = 3 AND v > 0",
    "m31_refine": f"WITH {BASE}, o AS (SELECT s.x, s.y, sum(a.v * b.v) o FROM sims s JOIN member a ON a.t = 'nation' AND a.x = s.x JOIN member b ON b.t = 'nation' AND b.x = s.y AND b.c = a.c GROUP BY 1, 2) SELECT s.t, s.x, s.y, round(s.s * (0.5 + 0.5 * coalesce(o, 0)), 6) s FROM sims s LEFT JOIN o USING (x, y)",
    "o22_top_relations": f"WITH {BASE} SELECT t, c, u, d, round(w, 6) w FROM lk ORDER BY round(w, 6) DESC, t, c, u, d LIMIT 20",
    "m25_evidence": f"WITH {BASE}, s AS (SELECT t, c, u, sum(w) w FROM sidew GROUP BY 1, 2, 3) SELECT t, c, u, round(w / sum(w) OVER (PARTITION BY t, c), 6) share FROM s",
    "a8_stats": f"WITH {BASE}, k AS (SELECT t, count(*) n FROM v GROUP BY 1) SELECT count(*) types, sum(n)::BIGINT vertices, (SELECT count(*) FROM edges) edges, sum(n * (n - 1) // 2)::BIGINT mapping FROM k",
    "w19_costs": f"""WITH {BASE}, n AS (SELECT t, count(*)::DOUBLE n FROM v GROUP BY 1), z AS (SELECT t, count(*)::DOUBLE z FROM sims GROUP BY 1),
k AS (SELECT n.t, n, n p, coalesce(z, 0) nnz FROM n LEFT JOIN z USING (t)), m AS (SELECT t, u, count(*)::DOUBLE m FROM edges GROUP BY 1, 2),
b AS (SELECT m.t, m.u, m, a.n, a.p, c.n n2, c.p p2, least(m, a.p * c.p) q FROM m JOIN k a ON a.t = m.t JOIN k c ON c.t = m.u),
part AS (SELECT t, sum(n * p + p * p2) a, sum(m + n * q) b FROM b GROUP BY 1)
SELECT 'members' operator, t, '' u, n * n * p + n * coalesce(a, 0) dense, nnz * p + coalesce(b, 0) sparse FROM k LEFT JOIN part USING (t)
UNION ALL SELECT 'links', t, u, n * p * p + p * (n * n2 + p2 * n2 + p * p2), n * p * p + p * (m + q + p * n2) FROM b
UNION ALL SELECT 'sweep_bound', '', '', (SELECT sum(n * n2 * (p + p2)) FROM b) + (SELECT sum(n * n * p) FROM k), (SELECT sum(m + q * (n + n2)) FROM b)
UNION ALL SELECT 'search', '', '', sum(p * n), sum(p * n) FROM k""",
}
