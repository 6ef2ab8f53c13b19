"""Registered queries on the product workload: graph, similarities, matchers, tuning, quality."""

from __future__ import annotations

from collections.abc import Callable
from concurrent.futures import ThreadPoolExecutor

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..baselines import matchers, matchmerge, mdl
from ..functions import similarity as S
from ..functions.text import words
from ..model import GraphSpec, SolveConfig, TypedGraph, user_similarity
from ..operators import build, candidates, costs, decode, evaluate, simgraph, solve, tuning
from ..operators.components import components
from ..operators.scratch import cut
from .. import workloads
from .others import similar_sets

CAP = 50
#: The registered solves have no limit of rounds and sweeps; they end when no super node can go and the objective has settled.
ROUNDS = SolveConfig(outer=None, inner=None)


def offers(spark, sf_dir) -> DataFrame:
    return workloads.offers(spark, sf_dir)


def candidate_pairs(records: DataFrame) -> DataFrame:
    """(x, y) across sources with two shared words of document frequency up to CAP."""
    tokens = workloads.offer_words(records).select(F.col("rid").alias("x"), F.col("word").alias("token"))
    p = candidates.shared_tokens(tokens, CAP, 2)
    return p.where(F.col("x") % 2 != F.col("y") % 2).select("x", "y")


def scored(records: DataFrame, pairs: DataFrame) -> DataFrame:
    """Pairs with the matchers' scores: name, price, description, manufacturer; null where a value is missing."""
    cols = ["title", "price", "description", "manufacturer"]
    a = records.select(F.col("rid").alias("x"), *[F.col(c).alias(f"a_{c}") for c in cols])
    b = records.select(F.col("rid").alias("y"), *[F.col(c).alias(f"b_{c}") for c in cols])
    d = pairs.join(a, "x").join(b, "y")
    both = lambda c: (F.col(f"a_{c}"), F.col(f"b_{c}"))
    return d.select("x", "y", S.qgram(*both("title")).alias("name"), S.numeric(*both("price")).alias("price"), S.cosine(*both("description")).alias("description"), S.jaro(*both("manufacturer")).alias("manufacturer"))


def w1_offers(spark, sf_dir):
    return offers(spark, sf_dir).withColumn("description", F.concat_ws(" ", "description")).withColumn("price", F.round("price", 4))


def w1_edges(spark, sf_dir):
    return workloads.offers_graph(offers(spark, sf_dir)).edges


def w1_stats(spark, sf_dir):
    return costs.graph_stats(workloads.offers_graph(offers(spark, sf_dir)))


def m18_weighted_neighbours(spark, sf_dir):
    return simgraph.weighted_common_neighbours(workloads.offers_graph(offers(spark, sf_dir)), "product", CAP).select("x", "y", F.round("s", 6).alias("s"))


def m19_neighbour_count(spark, sf_dir):
    return simgraph.common_neighbour_count(workloads.offers_graph(offers(spark, sf_dir)), "product", CAP)


def m29_sparsify(spark, sf_dir):
    s = simgraph.common_neighbour_count(workloads.offers_graph(offers(spark, sf_dir)), "product", CAP)
    return candidates.sparsify(s, 3, 2.0)


def o40_degree_cap(spark, sf_dir):
    return simgraph.capped_share(workloads.offers_graph(offers(spark, sf_dir)), "product", CAP).select("hubs", F.round("lost", 4).alias("lost"))


def s_scores(spark, sf_dir):
    r = offers(spark, sf_dir)
    d = scored(r, candidate_pairs(r))
    return d.select("x", "y", *[F.round(c, 6).alias(c) for c in d.columns[2:]])


def b1_conjunctive(spark, sf_dir):
    r = offers(spark, sf_dir)
    return matchers.match(scored(r, candidate_pairs(r)), matchers.PRODUCT)


def b4_weighted(spark, sf_dir):
    r = offers(spark, sf_dir)
    return matchers.match(scored(r, candidate_pairs(r)), matchers.PRODUCT_WEIGHTED)


def b9_pairwise(spark, sf_dir):
    r = offers(spark, sf_dir)
    return matchers.pairwise(scored(r, candidate_pairs(r)), "name", 0.6)


def _truth(records):
    return evaluate.true_pairs(records.select(F.col("rid").alias("x"), "entity", "source"))


def w4_quality_pairs(spark, sf_dir):
    r = offers(spark, sf_dir)
    d, t = cut(scored(r, candidate_pairs(r))), _truth(r)
    out = None
    for name, found in (("conjunctive", matchers.match(d, matchers.PRODUCT)), ("weighted", matchers.match(d, matchers.PRODUCT_WEIGHTED)), ("name_only", matchers.pairwise(d, "name", 0.6))):
        q = evaluate.pair_list(found, t).select(F.lit(name).alias("method"), "tp", "predicted", "actual", *[F.round(c, 6).alias(c) for c in "prf"])
        out = q if out is None else out.unionByName(q)
    return out


STEPS = tuning.steps(0, 1, 0.2)
COARSE = [{"w_name": a, "w_price": b, "w_description": c, "cut": d} for a in STEPS for b in STEPS for c in STEPS for d in STEPS if a or b or c]


def w7_grid_coarse(spark, sf_dir):
    r = offers(spark, sf_dir)
    q = tuning.grid_quality(scored(r, candidate_pairs(r)), _truth(r), COARSE, ["name", "price", "description"])
    return q.select("w_name", "w_price", "w_description", "cut", "tp", "predicted", F.round("f", 6).alias("f"))


def w7_grid_fine(spark, sf_dir):
    r = offers(spark, sf_dir)
    best, q = tuning.two_level_grid(cut(scored(r, candidate_pairs(r))), cut(_truth(r)), ["name", "description"])
    return q.select("w_name", "w_description", "cut", "tp", "predicted", F.round("f", 6).alias("f"))


def a12_blocking(spark, sf_dir):
    r = offers(spark, sf_dir)
    n = r.count()
    return evaluate.blocking(candidate_pairs(r), _truth(r), n).select(F.round("reduction", 6).alias("reduction"), F.round("kept", 6).alias("kept"))


def w17_null_sweep(spark, sf_dir):
    """Quality of two matchers as more prices and makers are missing."""
    base, out = cut(offers(spark, sf_dir)), None
    t = cut(_truth(base))
    for rate in (0, 25, 50, 90):
        r = workloads.with_nulls(base, rate)
        d = cut(scored(r, candidate_pairs(r)))
        for name, rule in (("conjunctive", matchers.PRODUCT), ("weighted", matchers.PRODUCT_WEIGHTED)):
            q = evaluate.pair_list(matchers.match(d, rule), t).select(F.lit(rate).alias("rate"), F.lit(name).alias("method"), "tp", "predicted", F.round("f", 6).alias("f"))
            out = q if out is None else out.unionByName(q)
    return out


def w5_sizes(spark, sf_dir):
    """Sizes of growing samples by key."""
    r, out = cut(offers(spark, sf_dir)), None
    for k in (2, 4, 6, 8, 10):
        q = costs.graph_stats(workloads.offers_graph(workloads.sample(r, "entity", k))).select(F.lit(k).alias("tenths"), "vertices", "edges")
        out = q if out is None else out.unionByName(q)
    return out


def word_similarity(g: TypedGraph, cut_: float = 0.93) -> DataFrame:
    """(x, y, s) both ways: Jaro-Winkler of words an edit apart; each word's best alone."""
    v = g.vertices.where("vtype = 'word'").select(F.col("vid").alias("x"), "label")
    p = candidates.deletions(v).join(v.withColumnRenamed("label", "a"), "x").join(v.select(F.col("x").alias("y"), F.col("label").alias("b")), "y")
    p = p.select("x", "y", S.jaro_winkler(F.col("a"), F.col("b")).alias("s")).where(F.col("s") >= cut_)
    return candidates.sparsify(p.unionByName(p.select(F.col("y").alias("x"), F.col("x").alias("y"), "s")), 1)


def both_ways(d: DataFrame, column: str, least: float) -> DataFrame:
    """(x, y, s) both ways of scored pairs above `least`; each vertex's three best."""
    d = d.where(F.col(column) > least).select("x", "y", F.col(column).alias("s"))
    return candidates.sparsify(d.unionByName(d.select(F.col("y").alias("x"), F.col("x").alias("y"), "s")), 3)


def graph_with_sims(records: DataFrame, kind: str) -> TypedGraph:
    """kind "graph": common neighbours weighted by inverse log degree; "string": title trigrams, and Jaro-Winkler of words; each product's three best."""
    g = workloads.offers_graph(records)
    if kind == "graph":
        return g.with_similarity("product", cut(candidates.sparsify(simgraph.weighted_common_neighbours(g, "product", CAP), 3)))
    g = g.with_similarity("product", cut(both_ways(scored(records, candidate_pairs(records)), "name", 0.5)))
    return g.with_similarity("word", cut(word_similarity(g)))


def w6_density(spark, sf_dir):
    r, out = offers(spark, sf_dir), None
    for kind in ("graph", "string"):
        q = costs.density(graph_with_sims(r, kind)).select(F.lit(kind).alias("variant"), "t", "nnz", F.round("share", 8).alias("share"))
        out = q if out is None else out.unionByName(q)
    return out


def m15_entities(spark, sf_dir) -> DataFrame:
    """(t, x, entity) of the method with common neighbours, solved in blocks of similar products with their words."""
    return decode.assign(solve.resolve(graph_with_sims(offers(spark, sf_dir), "graph"), ROUNDS))


def quality_rows(found: dict[str, Callable[[], DataFrame]], truth: DataFrame, scope: str) -> DataFrame:
    """(method, t, tp, predicted, actual, p, r, f) of entities by method, each made a table before the union.

    The methods run beside each other, as the last block of a solve keeps one core busy and leaves the others idle.
    """

    def rows(name: str) -> DataFrame:
        q = evaluate.pairs(found[name](), truth, scope)
        return cut(q.select(F.lit(name).alias("method"), "t", "tp", "predicted", "actual", *[F.round(c, 4).alias(c) for c in "prf"]))

    with ThreadPoolExecutor(len(found)) as pool:
        each = list(pool.map(rows, found))
    out = each[0]
    for q in each[1:]:
        out = out.unionByName(q)
    return out


def w4_quality_graph(spark, sf_dir) -> DataFrame:
    """Precision, recall and F of the graph methods and of match-merge on products, across sources."""
    r = cut(offers(spark, sf_dir))
    t = cut(r.select(F.lit("product").alias("t"), F.col("rid").alias("x"), "entity", "source"))
    g = workloads.offers_graph(r)
    found = {
        "TGS-graph": lambda: decode.assign(solve.resolve(graph_with_sims(r, "graph"), ROUNDS)),
        "TGS-string": lambda: decode.assign(solve.resolve(graph_with_sims(r, "string"), ROUNDS)),
        "MDL": lambda: mdl.summarize(cut(g.edges), cut(g.vertices), max_degree=None),
        "match-merge": lambda: match_merge(r).select(F.lit("product").alias("t"), "x", "entity"),
    }
    return quality_rows(found, t, "cross_source")


def b7_match_merge(spark, sf_dir) -> DataFrame:
    return match_merge(offers(spark, sf_dir))


def match_merge(records: DataFrame) -> DataFrame:
    """(x, entity): records merge until no pair of merged ones matches."""
    r = records.select(F.col("rid").alias("x"), F.array("title").alias("title"), F.array_compact(F.array("price")).alias("price"), F.array_compact(F.array("manufacturer")).alias("manufacturer"), "description")

    def cands(state):
        every = F.array_distinct(F.flatten(F.array(F.flatten(F.transform("title", lambda s: words(s))), F.coalesce("description", F.array().cast("array<string>")))))
        return candidates.shared_tokens(state.select("x", F.explode(every).alias("token")), CAP, 2).select("x", "y")

    def decide():
        best = lambda a, b, f: F.array_max(F.flatten(F.transform(a, lambda p: F.transform(b, lambda q: f(p, q)))))
        name = best(F.col("a_title"), F.col("b_title"), lambda p, q: S.qgram(p, q, 4, "jaccard"))
        price = best(F.col("a_price"), F.col("b_price"), S.numeric)
        return (name > 0.6) & (price > 0.5) & (S.cosine(F.col("a_description"), F.col("b_description")) > 0.5)

    union = lambda c: F.array_sort(F.array_distinct(F.flatten(F.collect_list(c))))
    return matchmerge.resolve(r, cands, decide, {c: union for c in ("title", "price", "manufacturer", "description")})


def b8_mdl(spark, sf_dir) -> DataFrame:
    """(t, x, entity) of the description-length summary: six rounds, with pairs by every word, however frequent."""
    g = workloads.offers_graph(cut(offers(spark, sf_dir)))
    return mdl.summarize(g.edges, g.vertices, max_degree=None)


def a11_start_bits(spark, sf_dir) -> DataFrame:
    """Description length before any merge, and with the true products as clusters."""
    r = offers(spark, sf_dir)
    g = workloads.offers_graph(r)
    one = g.vertices.select(F.col("vtype").alias("t"), F.col("vid").alias("x"), F.col("vid").alias("entity"))
    true = one.join(r.select(F.lit("product").alias("t"), F.col("rid").alias("x"), F.col("entity").alias("e")), ["t", "x"], "left").select("t", "x", F.coalesce(2 * F.col("e"), F.col("entity")).alias("entity"))
    return mdl.cost(g.edges, one).select(F.lit("single").alias("state"), "bits").unionByName(mdl.cost(g.edges, true).select(F.lit("true").alias("state"), "bits"))


def w10_counts(spark, sf_dir) -> DataFrame:
    """(round, t, p, found, actual, error): the number of entities that the search comes to, round by round, against the truth."""
    r = cut(offers(spark, sf_dir))
    _, counts = solve.resolve_counted(graph_with_sims(r, "graph"), ROUNDS)
    return evaluate.round_errors(counts, workloads.truth(r, "product", "rid"))


def w11_cooccurrence(spark, sf_dir) -> DataFrame:
    """Weight of links between true products and makers."""
    r = offers(spark, sf_dir).where("manufacturer is not null")
    return r.groupBy("entity", "manufacturer").agg(F.count(F.lit(1)).alias("n"))


def m4_from_spec(spark, sf_dir) -> DataFrame:
    """Edges of the five-type graph: product, title, maker, price, description."""
    r = offers(spark, sf_dir).withColumn("description", F.concat_ws(" ", "description"))
    g = build.from_spec(r, GraphSpec("product", "rid", {"title": ("title", True), "maker": ("manufacturer", False), "description": ("description", True)}))
    return g.edges.groupBy("t", "u").agg(F.count(F.lit(1)).alias("edges"), F.countDistinct("x").alias("n"), F.countDistinct("y").alias("m"))


def m5_triples(spark, sf_dir) -> DataFrame:
    """The same graph counted again from triples."""
    r = offers(spark, sf_dir).withColumn("description", F.concat_ws(" ", "description"))
    t = build.to_triples(r.select("rid", "title", "manufacturer", "description"), "rid", ["title", "manufacturer", "description"])
    g = build.from_triples(t, "product", {"title": ("title", True), "manufacturer": ("maker", False), "description": ("description", True)})
    return g.edges.groupBy("t", "u").agg(F.count(F.lit(1)).alias("edges"), F.countDistinct("x").alias("n"), F.countDistinct("y").alias("m"))


def o24_true_components(spark, sf_dir) -> DataFrame:
    return components(_truth(offers(spark, sf_dir)), "x", "y")


def s_more_scores(spark, sf_dir) -> DataFrame:
    """4-gram Jaccard, normalised Levenshtein of titles, and a user's similarity of prices, for candidate pairs."""
    r = offers(spark, sf_dir).select("rid", "title", "price")
    a = r.select(F.col("rid").alias("x"), F.col("title").alias("a"), F.col("price").alias("p"))
    b = r.select(F.col("rid").alias("y"), F.col("title").alias("b"), F.col("price").alias("q"))
    near = user_similarity(lambda p, q: 1 / (1 + (p - q).abs()))
    d = candidate_pairs(offers(spark, sf_dir)).join(a, "x").join(b, "y")
    return d.select("x", "y", F.round(S.qgram(F.col("a"), F.col("b"), 4, "jaccard"), 6).alias("fourgram"), F.round(S.edit(F.col("a"), F.col("b")), 6).alias("edit"), F.round(F.when(F.col("p").isNotNull() & F.col("q").isNotNull(), near(F.col("p"), F.col("q"))), 6).alias("mine"))


def o13_price_band(spark, sf_dir) -> DataFrame:
    r = offers(spark, sf_dir).select(F.col("rid").alias("x"), "price")
    return candidates.price_band(r, 0.25)


def o21_curve(spark, sf_dir) -> DataFrame:
    """Precision, recall and F of a cut at each title score."""
    r = offers(spark, sf_dir)
    d = scored(r, candidate_pairs(r)).select("x", "y", F.round("name", 3).alias("s"))
    return evaluate.curve(d, _truth(r)).select("s", *[F.round(c, 6).alias(c) for c in "prf"])


def o23_compare(spark, sf_dir) -> DataFrame:
    """Pairs that both product matchers find, and each alone."""
    r = offers(spark, sf_dir)
    d = cut(scored(r, candidate_pairs(r)))
    return evaluate.compare(matchers.match(d, matchers.PRODUCT), matchers.match(d, matchers.PRODUCT_WEIGHTED))


def o39_prefix(spark, sf_dir) -> DataFrame:
    """(x, y): offers of a word Jaccard of at least 0.6, candidates by the prefix filter between classes of equal words, without a cap on words."""
    return similar_sets(workloads.offer_words(offers(spark, sf_dir)).groupBy(F.col("rid").alias("x")).agg(F.collect_set("word").alias("tokens")), 0.6).select("x", "y")


def b14_evolved(spark, sf_dir) -> DataFrame:
    """The configuration that the genetic search ends with."""
    r = offers(spark, sf_dir)
    best = tuning.evolve(cut(scored(r, candidate_pairs(r))), cut(_truth(r)), ["name", "description"], generations=3)
    return spark.createDataFrame([(best["w_name"], best["w_description"], best["cut"], best["f"])], "w_name double, w_description double, cut double, f double")


QUERIES = {f.__name__: f for f in (s_more_scores, o13_price_band, o21_curve, o23_compare, o39_prefix, b14_evolved, w1_offers, w1_edges, w1_stats, m18_weighted_neighbours, m19_neighbour_count, m29_sparsify, o40_degree_cap, s_scores, b1_conjunctive, b4_weighted, b9_pairwise, w4_quality_pairs, w7_grid_coarse, w7_grid_fine, a12_blocking, w17_null_sweep, w5_sizes, w6_density, m15_entities, w4_quality_graph, b7_match_merge, b8_mdl, a11_start_bits, w10_counts, w11_cooccurrence, m4_from_spec, m5_triples, o24_true_components)}

LETTERS = r"list_filter(string_split_regex(lower(text), '[^\p{L}]+'), lambda s: length(s) > 0)"
ID = "('0x' || substr(md5({0}), 1, 15))::BIGINT"


def offers_sql(nulls: str = "") -> str:
    price = "CASE WHEN k % 7 = 0 THEN NULL WHEN k % 3 = 0 THEN p_retailprice * 0.95 ELSE p_retailprice END"
    return rf"""
docs AS (SELECT doc_id, {LETTERS} ws FROM documents),
pd AS (SELECT p.*, p_partkey k, ws, (p_partkey % 5 + 9 * (p_partkey // n.n))::INT off FROM part p, (SELECT count(*) n FROM documents) n, docs WHERE doc_id = p_partkey % n.n),
off0 AS (SELECT 2 * k rid, k entity, 'A' source, p_name || ' ' || p_type || ' ' || p_size title, p_brand manufacturer, p_retailprice price, ws[1 + off : 8 + off] description FROM pd
  UNION ALL SELECT 2 * k + 1, k, 'B', CASE k % 4 WHEN 0 THEN p_name || ' ' || p_size WHEN 1 THEN substr(p_name, 1, 1) || substr(p_name, 3) || ' ' || p_type || ' ' || p_size
    WHEN 2 THEN p_size || ' ' || p_type || ' ' || p_name ELSE p_name || ' new ' || p_type || ' ' || p_size END,
    CASE WHEN k % 20 = 1 THEN p_brand END, {price}, ws[3 + off : 8 + off] FROM pd WHERE k % 5 <> 0),
offers AS (SELECT {nulls or '*'} FROM off0),
wd AS (SELECT DISTINCT rid, unnest(list_concat(list_filter(string_split_regex(lower(title), ' +'), lambda s: s <> ''), coalesce(list_filter(string_split_regex(lower(manufacturer), ' +'), lambda s: s <> ''), []), description)) word FROM offers),
edges AS (SELECT 'product' t, rid x, 'word' u, {ID.format('word')} y, 1.0::DOUBLE w FROM wd)"""


PAIRS = f""",
df AS (SELECT word, count(*) df FROM wd GROUP BY 1),
cand AS (SELECT a.rid x, b.rid y FROM wd a JOIN wd b ON a.word = b.word AND a.rid < b.rid JOIN df ON df.word = a.word AND df <= {CAP} GROUP BY 1, 2 HAVING count(*) >= 2),
pairs AS (SELECT x, y FROM cand WHERE x % 2 <> y % 2),
gr AS (SELECT rid, list_distinct(list_transform(range(1, length(title) + 3), lambda i: substr('##' || lower(title) || '$$', i, 3))) g, price, list_distinct(description) ds, manufacturer FROM offers),
scored AS (SELECT x, y, 2.0 * len(list_intersect(a.g, b.g)) / (len(a.g) + len(b.g)) AS name,
  CASE WHEN a.price IS NOT NULL AND b.price IS NOT NULL THEN CASE WHEN greatest(abs(a.price), abs(b.price)) = 0 THEN 1.0 ELSE 1.0 - abs(a.price - b.price) / greatest(abs(a.price), abs(b.price)) END END price,
  CASE WHEN len(a.ds) > 0 AND len(b.ds) > 0 THEN len(list_intersect(a.ds, b.ds)) / sqrt(len(a.ds) * len(b.ds)) ELSE 0.0 END description,
  CASE WHEN a.manufacturer IS NOT NULL AND b.manufacturer IS NOT NULL THEN jaro_similarity(a.manufacturer, b.manufacturer) END manufacturer
  FROM pairs JOIN gr a ON a.rid = x JOIN gr b ON b.rid = y),
truth AS (SELECT 2 * p_partkey x, 2 * p_partkey + 1 y FROM part WHERE p_partkey % 5 <> 0)"""
CONJ = "SELECT x, y FROM scored WHERE name > 0.6 AND price > 0.5 AND description > 0.5"
WGT = """SELECT x, y FROM scored WHERE name >= 0.4 AND (20 * name + 10 * coalesce(manufacturer, 0) + 5 * coalesce(price, 0) + coalesce(description, 0))
  / (20 + CASE WHEN manufacturer IS NULL THEN 0 ELSE 10 END + CASE WHEN price IS NULL THEN 0 ELSE 5 END + CASE WHEN description IS NULL THEN 0 ELSE 1 END) > 0.7"""
NAME = "SELECT x, y FROM scored WHERE name > 0.6"
W = f"WITH {offers_sql()}"
WP = W + PAIRS
DEG = f""",
inc AS (SELECT t, x, u, y, w FROM edges), zd AS (SELECT y z, sum(w) d, count(*) n FROM edges GROUP BY 1),
pth AS (SELECT y z, x, d FROM edges JOIN zd ON z = y WHERE n <= {CAP})"""
COUNT = "SELECT a.x, b.x y, count(*)::DOUBLE s FROM pth a JOIN pth b ON a.z = b.z AND a.x <> b.x GROUP BY 1, 2"
STATS = "SELECT (SELECT count(DISTINCT x) FROM edges) a, (SELECT count(DISTINCT y) FROM edges) b, count(*) edges FROM edges"


def _quality(name: str, body: str, extra: str = "", cols: str = "tp, predicted, actual, round(p, 6) p, round(r, 6) r, round(f, 6) f", lead: str = "method") -> str:
    return f"SELECT {extra}'{name}' {lead}, {cols} FROM (SELECT *, CASE WHEN p + r > 0 THEN 2 * p * r / (p + r) ELSE 0 END f FROM (SELECT *, CASE WHEN predicted > 0 THEN tp / predicted ELSE 0 END p, tp / actual r FROM (SELECT count(*) FILTER (WHERE (x, y) IN (SELECT (x, y) FROM truth)) tp, count(*) predicted, (SELECT count(*) FROM truth) actual FROM ({body}))))"


def _nulls(rate: int) -> str:
    return f"* REPLACE (CASE WHEN entity % 100 < {rate} THEN NULL ELSE price END AS price, CASE WHEN entity % 100 < {rate} THEN NULL ELSE manufacturer END AS manufacturer)"


def _sizes(k: int) -> str:
    return f"SELECT {k} tenths, count(DISTINCT x) + count(DISTINCT y) vertices, count(*) edges FROM edges WHERE (x // 2) % 10 < {k}"


def _graded(name: str, grid: str) -> str:
    """CTE name: quality of every configuration of a grid over name and description."""
    return f"""{name}_h AS (SELECT s.*, t.x IS NOT NULL hit FROM scored s LEFT JOIN truth t ON t.x = s.x AND t.y = s.y),
{name}_c AS (SELECT w_name, w_description, cut, count(*) FILTER (WHERE ok AND hit) tp, count(*) FILTER (WHERE ok) predicted FROM (SELECT *, w_name * name + w_description * coalesce(description, 0) > cut * (w_name + w_description) ok FROM {name}_h, {grid}) GROUP BY 1, 2, 3),
{name}_r AS (SELECT *, CASE WHEN predicted > 0 THEN tp / predicted ELSE 0 END p, tp / (SELECT count(*) FROM truth) r FROM {name}_c),
{name} AS MATERIALIZED (SELECT *, CASE WHEN p + r > 0 THEN 2 * p * r / (p + r) ELSE 0 END f FROM {name}_r)"""


def _thinned(sims: str, top: int) -> str:
    """Number of similarities left when each vertex keeps its best, made symmetric."""
    return f"SELECT count(*) FROM (SELECT x, y FROM (SELECT * FROM {sims} QUALIFY row_number() OVER (PARTITION BY x ORDER BY s DESC, y) <= {top}) UNION SELECT y, x FROM (SELECT * FROM {sims} QUALIFY row_number() OVER (PARTITION BY x ORDER BY s DESC, y) <= {top}))"


_GRID = ", ".join(f"({c['w_name']}::DOUBLE, {c['w_price']}::DOUBLE, {c['w_description']}::DOUBLE, {c['cut']}::DOUBLE)" for c in COARSE)
_M4 = """SELECT 'product' t, 'title' u, count(*) edges, count(DISTINCT rid) n, count(DISTINCT w) m FROM (SELECT DISTINCT rid, unnest(list_filter(string_split_regex(lower(title), ' +'), lambda s: s <> '')) w FROM offers)
UNION ALL SELECT 'product', 'maker', count(*), count(DISTINCT rid), count(DISTINCT manufacturer) FROM offers WHERE manufacturer IS NOT NULL
UNION ALL SELECT 'product', 'description', count(*), count(DISTINCT rid), count(DISTINCT w) FROM (SELECT DISTINCT rid, unnest(description) w FROM offers)"""

SQL = {
    "w1_offers": f"{W} SELECT rid, entity, source, title, manufacturer, round(price, 4) price, coalesce(array_to_string(description, ' '), '') description FROM offers",
    "w1_edges": f"{W} SELECT * FROM edges",
    "w1_stats": f"{W}, s AS ({STATS}) SELECT 2::BIGINT types, a + b vertices, edges, (a * (a - 1) // 2 + b * (b - 1) // 2)::BIGINT mapping FROM s",
    "m18_weighted_neighbours": f"{W}{DEG} SELECT a.x, b.x y, round(sum(1 / ln(a.d)), 6) s FROM pth a JOIN pth b ON a.z = b.z AND a.x <> b.x WHERE a.d > 1 GROUP BY 1, 2",
    "m19_neighbour_count": f"{W}{DEG} {COUNT}",
    "m29_sparsify": f"{W}{DEG}, s AS ({COUNT}), t AS (SELECT x, y, s FROM s WHERE s >= 2 QUALIFY row_number() OVER (PARTITION BY x ORDER BY s DESC, y) <= 3) SELECT x, y, max(s) s FROM (SELECT x, y, s FROM t UNION ALL SELECT y, x, s FROM t) GROUP BY 1, 2",
    "o40_degree_cap": f"{W}{DEG} SELECT count(*) hubs, round(coalesce(sum(1 / ln(d)), 0), 4) lost FROM zd WHERE n > {CAP} AND d > 1",
    "s_scores": f"{WP} SELECT x, y, round(name, 6) AS name, round(price, 6) price, round(description, 6) description, round(manufacturer, 6) manufacturer FROM scored",
    "b1_conjunctive": f"{WP} {CONJ}",
    "b4_weighted": f"{WP} {WGT}",
    "b9_pairwise": f"{WP} {NAME}",
    "w4_quality_pairs": f"{WP} {_quality('conjunctive', CONJ)} UNION ALL {_quality('weighted', WGT)} UNION ALL {_quality('name_only', NAME)}",
    "w7_grid_coarse": f"""{WP}, grid(w_name, w_price, w_description, cut) AS (VALUES {_GRID}),
h AS (SELECT s.*, t.x IS NOT NULL hit FROM scored s LEFT JOIN truth t ON t.x = s.x AND t.y = s.y),
q AS (SELECT w_name, w_price, w_description, cut, count(*) FILTER (WHERE ok AND hit) tp, count(*) FILTER (WHERE ok) predicted FROM (SELECT *, w_name * name + w_price * coalesce(price, 0) + w_description * coalesce(description, 0) > cut * (w_name + w_price + w_description) ok FROM h, grid) GROUP BY 1, 2, 3, 4)
SELECT w_name, w_price, w_description, cut, tp, predicted, round(CASE WHEN tp > 0 THEN 2.0 * tp / (predicted + (SELECT count(*) FROM truth)) ELSE 0 END, 6) f FROM q""",
    "w7_grid_fine": f"""{WP}, one(a) AS (SELECT unnest({STEPS}::DOUBLE[])), grid AS (SELECT n.a w_name, d.a w_description, c.a cut FROM one n, one d, one c WHERE n.a > 0 OR d.a > 0),
{_graded('coarse', 'grid')}, best AS (SELECT * FROM coarse ORDER BY f DESC, w_name, w_description, cut LIMIT 1), off(i) AS (SELECT unnest(range(-5, 6))),
near AS (SELECT DISTINCT greatest(0.0, round(w_name + a.i * 0.01::DOUBLE, 6)) w_name, greatest(0.0, round(w_description + b.i * 0.01::DOUBLE, 6)) w_description, greatest(0.0, round(cut + c.i * 0.01::DOUBLE, 6)) cut FROM best, off a, off b, off c),
{_graded('fine', 'near')} SELECT w_name, w_description, cut, tp, predicted, round(f, 6) f FROM fine WHERE w_name > 0 OR w_description > 0""",
    "w6_density": f"""{WP}{DEG}, sg AS (SELECT a.x, b.x y, sum(1 / ln(a.d)) s FROM pth a JOIN pth b ON a.z = b.z AND a.x <> b.x WHERE a.d > 1 GROUP BY 1, 2),
ss AS (SELECT x, y, name s FROM scored WHERE name > 0.5 UNION ALL SELECT y, x, name FROM scored WHERE name > 0.5),
lab AS (SELECT DISTINCT word, {ID.format('word')} id FROM wd),
del AS (SELECT id, word, unnest(list_distinct(list_concat([word], list_transform(range(1, length(word) + 1), lambda i: substr(word, 1, i - 1) || substr(word, i + 1))))) k FROM lab WHERE length(word) >= 4),
cw AS (SELECT DISTINCT a.id x, b.id y, a.word a, b.word b FROM del a JOIN del b ON a.k = b.k AND a.id < b.id),
jw AS (SELECT x, y, CASE WHEN jaro_similarity(a, b) > 0.7 THEN jaro_winkler_similarity(a, b) ELSE jaro_similarity(a, b) END s FROM cw), jc AS (SELECT * FROM jw WHERE s >= 0.93),
sw AS (SELECT x, y, s FROM jc UNION ALL SELECT y, x, s FROM jc),
n AS (SELECT (SELECT count(DISTINCT x) FROM edges) a, (SELECT count(DISTINCT y) FROM edges) b),
k(variant, t, nnz, n) AS (SELECT 'graph', 'product', ({_thinned('sg', 3)}), a FROM n UNION ALL SELECT 'graph', 'word', 0, b FROM n
  UNION ALL SELECT 'string', 'product', ({_thinned('ss', 3)}), a FROM n UNION ALL SELECT 'string', 'word', ({_thinned('sw', 1)}), b FROM n)
SELECT variant, t, nnz, round(nnz / (n * (n - 1)), 8) share FROM k""",
    "a12_blocking": f"{WP}, c AS (SELECT count(*) n FROM offers), q AS (SELECT count(*) p, count(*) FILTER (WHERE (x, y) IN (SELECT (x, y) FROM truth)) tp FROM pairs) SELECT round(1 - p / (n * (n - 1) / 2), 6) reduction, round(tp / (SELECT count(*) FROM truth), 6) kept FROM q, c",
    "w17_null_sweep": " UNION ALL ".join(
        f"(WITH {offers_sql(_nulls(r))}{PAIRS} {_quality('conjunctive', CONJ, f'{r} rate, ', 'tp, predicted, round(f, 6) f')} UNION ALL {_quality('weighted', WGT, f'{r} rate, ', 'tp, predicted, round(f, 6) f')})" for r in (0, 25, 50, 90)
    ),
    "s_more_scores": f"""{WP}, g4 AS (SELECT rid, title, price, list_distinct(list_transform(range(1, length(title) + 4), lambda i: substr('###' || lower(title) || '$$$', i, 4))) g FROM offers)
SELECT x, y, round(len(list_intersect(a.g, b.g)) / len(list_distinct(list_concat(a.g, b.g))), 6) fourgram, round(1 - levenshtein(a.title, b.title) / greatest(length(a.title), length(b.title)), 6) edit, round(1 / (1 + abs(a.price - b.price)), 6) mine FROM pairs JOIN g4 a ON a.rid = x JOIN g4 b ON b.rid = y""",
    "o13_price_band": f"{W} SELECT a.rid x, b.rid y FROM offers a JOIN offers b ON a.rid < b.rid AND abs(a.price - b.price) <= 0.25",
    "o21_curve": f"""{WP}, c AS (SELECT round(name, 3) s, count(*) n, count(t.x) h FROM scored c LEFT JOIN truth t ON t.x = c.x AND t.y = c.y GROUP BY 1), k AS (SELECT s, sum(h) OVER (ORDER BY s DESC) tp, sum(n) OVER (ORDER BY s DESC) predicted FROM c),
q AS (SELECT s, tp / predicted p, tp / (SELECT count(*) FROM truth) r FROM k) SELECT s, round(p, 6) p, round(r, 6) r, round(CASE WHEN p + r > 0 THEN 2 * p * r / (p + r) ELSE 0 END, 6) f FROM q""",
    "o23_compare": f"{WP}, a AS ({CONJ}), b AS ({WGT}) SELECT 'both' side, (SELECT count(*) FROM a JOIN b USING (x, y)) pairs UNION ALL SELECT 'first', (SELECT count(*) FROM a ANTI JOIN b USING (x, y)) UNION ALL SELECT 'second', (SELECT count(*) FROM b ANTI JOIN a USING (x, y))",
    "o39_prefix": f"{W}, n AS (SELECT rid, count(*) n FROM wd GROUP BY 1), c AS (SELECT a.rid x, b.rid y, count(*) c FROM wd a JOIN wd b ON a.word = b.word AND a.rid < b.rid GROUP BY 1, 2) SELECT x, y FROM c JOIN n a ON a.rid = x JOIN n b ON b.rid = y WHERE c / (a.n + b.n - c) >= 0.6",
    "w5_sizes": f"{W} " + " UNION ALL ".join(_sizes(k) for k in (2, 4, 6, 8, 10)),
    "a11_start_bits": f"""{W}, one AS (SELECT count(*) bits FROM edges), size AS (SELECT entity, count(*) s FROM offers GROUP BY 1),
tr AS (SELECT entity, y, count(*) n, any_value(s) s FROM edges JOIN offers ON rid = x JOIN size USING (entity) GROUP BY 1, 2)
SELECT 'single' state, bits FROM one UNION ALL SELECT 'true', sum(least(n, s - n + 1))::BIGINT FROM tr""",
    "w11_cooccurrence": f"{W} SELECT entity, manufacturer, count(*) n FROM offers WHERE manufacturer IS NOT NULL GROUP BY 1, 2",
    "m4_from_spec": f"{W} {_M4}",
    "m5_triples": f"{W} {_M4}",
    "o24_true_components": "SELECT 2 * p_partkey id, 2 * p_partkey component FROM part WHERE p_partkey % 5 <> 0 UNION ALL SELECT 2 * p_partkey + 1, 2 * p_partkey FROM part WHERE p_partkey % 5 <> 0",
}
