"""Registered queries on the remaining workloads: documents, pages, events, vectors, conversations."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..functions import similarity as S
from ..functions.text import host, letter_words, strip_html, url_path
from ..model import GraphSpec
from ..operators import build, candidates, costs, decode, evaluate, simgraph, solve
from ..operators.scratch import cut, release
from ..streaming import edges as feed
from ..workloads import table


def w12_exact_pairs(spark, sf_dir):
    """Groups of documents with equal text: (first, copies)."""
    d = table(spark, sf_dir, "documents")
    return d.groupBy(F.sha2("text", 256).alias("h")).agg(F.min("doc_id").alias("first"), F.count(F.lit(1)).alias("copies")).where("copies > 1").select("first", "copies")


def w12_edges(spark, sf_dir):
    """Sizes of the document graph: words, sources and languages as types."""
    d = table(spark, sf_dir, "documents")
    w = d.select("doc_id", F.explode(F.array_distinct(letter_words(F.col("text")))).alias("word"))
    return w.groupBy("doc_id").agg(F.count(F.lit(1)).alias("words")).join(d.select("doc_id", "source", "lang"), "doc_id")


def shingle_sets(docs: DataFrame) -> DataFrame:
    """(x, tokens): the distinct 3-word shingles of each document that has one."""
    d = docs.select("doc_id", letter_words(F.col("text")).alias("ws")).where("size(ws) >= 3")
    return d.select(F.col("doc_id").alias("x"), F.expr("array_distinct(transform(sequence(1, greatest(size(ws) - 2, 1)), i -> concat_ws(' ', slice(ws, i, 3))))").alias("tokens"))


def shingle_tokens(spark, sf_dir) -> DataFrame:
    d = table(spark, sf_dir, "documents").select("doc_id", letter_words(F.col("text")).alias("ws")).where("size(ws) >= 3")
    s = F.expr("array_distinct(transform(sequence(1, size(ws) - 2), i -> concat_ws(' ', slice(ws, i, 3))))")
    return d.select(F.col("doc_id").alias("x"), F.explode(s).alias("token"))


def w12_shingle_pairs(spark, sf_dir):
    """(x, y, j): documents of 3-word-shingle Jaccard of at least 0.5 on shingles of up to 60 documents."""
    t = shingle_tokens(spark, sf_dir)
    df = t.groupBy("token").agg(F.count(F.lit(1)).alias("df")).where("df <= 60")
    t = t.join(df.select("token"), "token")
    n = t.groupBy("x").agg(F.count(F.lit(1)).alias("n"))
    p = candidates.shared_tokens(t, 60, 1).join(n, "x").join(n.select(F.col("x").alias("y"), F.col("n").alias("m")), "y")
    p = p.withColumn("j", F.col("common") / (F.col("n") + F.col("m") - F.col("common"))).where("j >= 0.5")
    return p.select("x", "y", F.round("j", 6).alias("j"))


def similar_classes(sets: DataFrame, threshold: float) -> tuple[DataFrame, DataFrame]:
    """((x, rep), (x, y, j)): the class of equal sets of every x, and all pairs of classes of Jaccard of at least threshold, x < y. sets: (x, tokens).

    Tokens become hashes of 64 bits. Candidates come from the prefix filter, which loses none.
    """
    s = sets.select("x", F.transform("tokens", lambda t: F.xxhash64(t)).alias("tokens"))
    s = cut(s.withColumn("h", F.sha2(F.array_join(F.array_sort("tokens"), " "), 256)))
    member = cut(s.select("x", F.min("x").over(W.partitionBy("h")).alias("rep")))
    reps = s.join(member.where("x = rep").select("x"), "x").select("x", "tokens")
    p = cut(candidates.prefix(reps.select("x", F.explode("tokens").alias("token")), threshold))
    p = p.join(reps, "x").join(reps.select(F.col("x").alias("y"), F.col("tokens").alias("others")), "y")
    p = p.withColumn("c", F.size(F.array_intersect("tokens", "others"))).withColumn("j", F.col("c") / (F.size("tokens") + F.size("others") - F.col("c")))
    p = cut(p.where(F.col("j") >= threshold).select("x", "y", "j"))
    release(s)
    return member, p


def similar_sets(sets: DataFrame, threshold: float) -> DataFrame:
    """(x, y, j), x < y: all pairs of Jaccard of at least threshold on whole sets, those of classes of equal sets spelled out. sets: (x, tokens)."""
    member, p = similar_classes(sets, threshold)
    a, b = member.select(F.col("x").alias("a"), F.col("rep").alias("x")), member.select(F.col("x").alias("b"), F.col("rep").alias("y"))
    across = p.join(a, "x").join(b, "y").select(F.least("a", "b").alias("x"), F.greatest("a", "b").alias("y"), "j")
    return across.unionByName(a.join(b, F.col("x") == F.col("y")).where("a < b").select(F.col("a").alias("x"), F.col("b").alias("y"), F.lit(1.0).alias("j")))


def w12_shingle_pairs_whole(spark, sf_dir):
    """(x, y, j): all documents of 3-word-shingle Jaccard of at least 0.5, on all their shingles."""
    return similar_sets(shingle_sets(table(spark, sf_dir, "documents")), 0.5).select("x", "y", F.round("j", 6).alias("j"))


def w13_page_graph(spark, sf_dir):
    p = table(spark, sf_dir, "pages")
    title = letter_words(F.regexp_extract("html", "<title>([^<]*)</title>", 1))
    a = p.select(F.lit("page").alias("t"), F.col("page_id").alias("x"), F.lit("host").alias("u"), host(F.col("url")).alias("label"))
    b = p.select(F.lit("page").alias("t"), F.col("page_id").alias("x"), F.lit("word").alias("u"), F.explode(F.array_distinct(title)).alias("label"))
    return a.unionByName(b)


def o30_paths(spark, sf_dir):
    return table(spark, sf_dir, "pages").select("page_id", url_path(F.col("url")).alias("path"), (F.length(strip_html(F.col("html"))) > 0).alias("has_text"))


def w14_window_degrees(spark, sf_dir):
    d = feed.window_degrees(feed.event_edges(table(spark, sf_dir, "events")))
    return d.withColumn("start", F.date_format("start", "yyyy-MM-dd"))


def w14_sessions(spark, sf_dir):
    return feed.sessions(table(spark, sf_dir, "events")).groupBy("x").agg(F.count(F.lit(1)).alias("sessions"), F.sum("events").alias("events"))


def o15_asof(spark, sf_dir):
    """Each purchase with the user's last earlier click value."""
    e = table(spark, sf_dir, "events").select("event_id", "user_id", "ts", "event_type", "value")
    kinds = e.groupBy("user_id", "ts").agg(F.max("event_id").alias("event_id"))
    right = e.join(kinds, ["user_id", "ts", "event_id"]).where("event_type = 'click'").select("user_id", "ts", F.col("value").alias("last_click"))
    left = e.where("event_type = 'purchase'").select("event_id", "user_id", "ts")
    return feed.asof(left, right, "user_id", "ts", "last_click").select("event_id", F.round("last_click", 6).alias("last_click"))


def w16_turn_graph(spark, sf_dir):
    t = table(spark, sf_dir, "conversations")
    return t.select("conv_id", "turn", "role", F.size(F.array_distinct(letter_words(F.col("text")))).cast("long").alias("words"))


def w16_containment(spark, sf_dir):
    """(doc_id, item_id, common): 8-word shingles of benchmark items found in documents."""

    def shingles(df, key):
        ws = df.select(F.col(key), letter_words(F.col("text")).alias("ws")).where("size(ws) >= 8")
        return ws.select(key, F.explode(F.expr("array_distinct(transform(sequence(1, size(ws) - 7), i -> concat_ws(' ', slice(ws, i, 8))))")).alias("s"))

    a = shingles(table(spark, sf_dir, "documents"), "doc_id")
    return a.join(shingles(table(spark, sf_dir, "benchmark"), "item_id"), "s").groupBy("doc_id", "item_id").agg(F.count(F.lit(1)).alias("common"))


def w11_supply(spark, sf_dir):
    """Links of suppliers and brands through order lines, the strongest three a supplier."""
    p = table(spark, sf_dir, "part").select(F.col("p_partkey").alias("l_partkey"), "p_brand")
    n = table(spark, sf_dir, "lineitem").select("l_partkey", "l_suppkey").join(p, "l_partkey").groupBy("l_suppkey", "p_brand").agg(F.count(F.lit(1)).alias("n"))
    return n.withColumn("r", F.row_number().over(W.partitionBy("l_suppkey").orderBy(F.desc("n"), "p_brand"))).where("r <= 3").select("l_suppkey", "p_brand", "n", F.col("r").cast("long").alias("r"))


def a13_search_effort(spark, sf_dir):
    """Candidates that one round of each search looks at, for the master-data graph's sizes."""
    n = [table(spark, sf_dir, t).count() for t in ("customer", "nation", "region")]
    rows = [(m, round(costs.search_effort(m, n), 3)) for m in ("removal", "merging", "merging_heap", "splitting", "enumeration")]
    return spark.createDataFrame(rows, "method string, examined double")


def o18_rollup(spark, sf_dir):
    """Counts of lines over every combination of flag and status."""
    l = table(spark, sf_dir, "lineitem")  # noqa: E741
    return l.cube("l_returnflag", "l_linestatus").agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("l_quantity"), 2).alias("quantity"))


def similar_text_quality(docs: DataFrame, threshold: float = 0.5) -> DataFrame:
    """One row (tp, predicted, actual, p, r, f): pairs of similar shingle sets against pairs of equal texts, counted by classes of copies, not listed."""
    texts = docs.where("text is not null").groupBy(F.sha2("text", 256).alias("h")).agg(F.min("doc_id").alias("x"), F.count(F.lit(1)).alias("n"))
    texts = cut(texts.select("x", "n"))
    member, p = similar_classes(shingle_sets(docs.join(texts.select(F.col("x").alias("doc_id")), "doc_id", "left_semi")), threshold)
    inside = lambda n: F.coalesce(F.sum(F.expr(f"{n} * ({n} - 1) div 2")), F.lit(0))
    own = texts.join(member, "x")
    size = cut(own.groupBy("rep").agg(F.sum("n").alias("n")))
    across = p.join(size.select(F.col("rep").alias("x"), "n"), "x").join(size.select(F.col("rep").alias("y"), F.col("n").alias("m")), "y").agg(F.coalesce(F.sum(F.expr("n * m")), F.lit(0)).alias("across"))
    row = own.agg(inside("n").alias("tp")).crossJoin(size.agg(inside("n").alias("same"))).crossJoin(across).crossJoin(texts.agg(inside("n").alias("actual")))
    return evaluate.rates(row.select("tp", F.expr("same + across").alias("predicted"), "actual"))


def w12_quality(spark, sf_dir):
    """Pairs of similar shingle sets against pairs of equal texts."""
    return similar_text_quality(table(spark, sf_dir, "documents")).select("tp", "predicted", "actual", *[F.round(c, 6).alias(c) for c in "prf"])


def w15_cosine_topk(spark, sf_dir):
    """(x, y, s): the five nearest vectors of every vector whose id is divisible by 50."""
    v = table(spark, sf_dir, "embeddings").select(F.col("vec_id").alias("y"), F.col("embedding").alias("v"))
    q = v.where("y % 50 = 0").select(F.col("y").alias("x"), F.col("v").alias("u"))
    return candidates.nearest(q, v, 5).select("x", "y", F.round("s", 6).alias("s"))


def w8_mini(spark, sf_dir):
    """(x, entity) of five invented product records: two of one product, two spellings of a maker, a missing price, a misleading title."""
    rows = [(1, "red lamp", "acme", 10.0), (2, "red lamp large", "acme", 10.0), (3, "blue chair", "akme", None), (4, "red chair", "bolt", 55.0), (5, "blue chair", "acme", 20.0)]
    d = spark.createDataFrame(rows, "rid long, title string, maker string, price double").withColumn("price", F.col("price").cast("string"))
    g = build.from_spec(d, GraphSpec("product", "rid", {"title": ("title", True), "maker": ("maker", False), "price": ("price", False)}))
    g = g.with_similarity("product", simgraph.weighted_common_neighbours(g, "product", None, smooth=True))
    v = g.vertices.where("vtype = 'maker'")
    alike = v.select(F.col("vid").alias("x"), F.col("label").alias("a")).join(v.select(F.col("vid").alias("y"), F.col("label").alias("b"))).where("x < y")
    g = g.with_similarity("maker", alike.select("x", "y", S.jaro_winkler(F.col("a"), F.col("b")).alias("s")).where("s > 0.8"))
    return decode.assign(solve.resolve(g)).where("t = 'product'").select("x", "entity")


QUERIES = {f.__name__: f for f in (w12_exact_pairs, w12_edges, w12_shingle_pairs, w12_shingle_pairs_whole, w13_page_graph, o30_paths, w14_window_degrees, w14_sessions, o15_asof, w16_turn_graph, w16_containment, w11_supply, a13_search_effort, o18_rollup, w12_quality, w15_cosine_topk, w8_mini)}

L = r"list_filter(string_split_regex(lower({0}), '[^\p{{L}}]+'), lambda s: length(s) > 0)"
WS = L.format("text")


def _sh(name: str, table_: str, key: str, k: int) -> str:
    return f"{name} AS (SELECT DISTINCT {key}, unnest(list_transform(range(1, len(ws) - {k - 2}), lambda i: array_to_string(ws[i : i + {k - 1}], ' '))) s FROM (SELECT {key}, {WS} ws FROM {table_}) WHERE len(ws) >= {k})"


SQL = {
    "w12_exact_pairs": "SELECT min(doc_id) AS first, count(*) copies FROM documents GROUP BY text HAVING count(*) > 1",
    "w12_edges": f"SELECT doc_id, len(list_distinct({WS}))::BIGINT words, source, lang FROM documents WHERE len({WS}) > 0",
    "w12_shingle_pairs": f"WITH {_sh('t0', 'documents', 'doc_id', 3)}, df AS (SELECT s, count(*) df FROM t0 GROUP BY 1), t AS (SELECT doc_id, s FROM t0 JOIN df USING (s) WHERE df <= 60), n AS (SELECT doc_id, count(*) n FROM t GROUP BY 1), p AS (SELECT a.doc_id x, b.doc_id y, count(*) c FROM t a JOIN t b ON a.s = b.s AND a.doc_id < b.doc_id GROUP BY 1, 2) SELECT x, y, round(c / (a.n + b.n - c), 6) j FROM p JOIN n a ON a.doc_id = x JOIN n b ON b.doc_id = y WHERE c / (a.n + b.n - c) >= 0.5",
    "w12_shingle_pairs_whole": f"WITH {_sh('t', 'documents', 'doc_id', 3)}, n AS (SELECT doc_id, count(*) n FROM t GROUP BY 1), p AS (SELECT a.doc_id x, b.doc_id y, count(*) c FROM t a JOIN t b ON a.s = b.s AND a.doc_id < b.doc_id GROUP BY 1, 2) SELECT x, y, round(c / (a.n + b.n - c), 6) j FROM p JOIN n a ON a.doc_id = x JOIN n b ON b.doc_id = y WHERE c / (a.n + b.n - c) >= 0.5",
    "w13_page_graph": f"SELECT 'page' t, page_id x, 'host' u, lower(regexp_extract(url, '^[a-zA-Z]+://([^/?#:]+)', 1)) AS label FROM pages UNION ALL SELECT 'page', page_id, 'word', unnest(list_distinct({L.format(chr(34) + 'tt' + chr(34))})) FROM (SELECT page_id, regexp_extract(html, '<title>([^<]*)</title>', 1) tt FROM pages)",
    "w14_window_degrees": "WITH e AS (SELECT ts, 'event_type' u, event_type AS label FROM events UNION ALL SELECT ts, 'k', json_extract_string(props, '$.k') FROM events) SELECT strftime(date_trunc('day', ts), '%Y-%m-%d') AS start, u, label, count(*) AS degree FROM e WHERE label IS NOT NULL GROUP BY 1, 2, 3",
    "w14_sessions": "WITH g AS (SELECT user_id x, CASE WHEN ts >= lag(ts) OVER (PARTITION BY user_id ORDER BY ts) + INTERVAL 6 HOUR OR lag(ts) OVER (PARTITION BY user_id ORDER BY ts) IS NULL THEN 1 ELSE 0 END b FROM events) SELECT x, sum(b)::BIGINT sessions, count(*) events FROM g GROUP BY 1",
    "o15_asof": "WITH r AS (SELECT user_id, ts, arg_max(event_type, event_id) et, arg_max(value, event_id) v FROM events GROUP BY 1, 2), c AS (SELECT user_id, ts, v FROM r WHERE et = 'click'), l AS (SELECT event_id, user_id, ts FROM events WHERE event_type = 'purchase') SELECT event_id, round(v, 6) last_click FROM l ASOF LEFT JOIN c ON c.user_id = l.user_id AND c.ts <= l.ts",
    "w16_turn_graph": f"SELECT conv_id, turn, role, len(list_distinct({WS}))::BIGINT words FROM conversations",
    "w16_containment": f"WITH {_sh('a', 'documents', 'doc_id', 8)}, {_sh('b', 'benchmark', 'item_id', 8)} SELECT doc_id, item_id, count(*) common FROM a JOIN b USING (s) GROUP BY 1, 2",
    "w11_supply": "WITH n AS (SELECT l_suppkey, p_brand, count(*) n FROM lineitem JOIN part ON p_partkey = l_partkey GROUP BY 1, 2) SELECT l_suppkey, p_brand, n, row_number() OVER (PARTITION BY l_suppkey ORDER BY n DESC, p_brand) r FROM n QUALIFY r <= 3",
    "w15_cosine_topk": "WITH p AS (SELECT a.vec_id x, b.vec_id y, list_cosine_similarity(a.embedding::DOUBLE[], b.embedding::DOUBLE[]) s FROM embeddings a JOIN embeddings b ON a.vec_id <> b.vec_id WHERE a.vec_id % 50 = 0) SELECT x, y, round(s, 6) s FROM p QUALIFY row_number() OVER (PARTITION BY x ORDER BY s DESC, y) <= 5",
    "o30_paths": r"SELECT page_id, regexp_replace(regexp_replace(regexp_extract(url, '^[a-zA-Z]+://[^/?#]+([^?#]*)', 1), '\.html?$', ''), '/+$', '') AS path, regexp_matches(regexp_replace(regexp_replace(regexp_replace(html, '(?is)<script[^>]*>.*?</script>', ' ', 'g'), '(?is)<style[^>]*>.*?</style>', ' ', 'g'), '<[^>]*>', ' ', 'g'), '\S') has_text FROM pages",
    "a13_search_effort": """WITH n AS (SELECT (SELECT count(*) FROM customer)::DOUBLE a, (SELECT count(*) FROM nation)::DOUBLE b, (SELECT count(*) FROM region)::DOUBLE c)
SELECT 'removal' AS method, a + b + c examined FROM n UNION ALL SELECT 'splitting', a + b + c FROM n UNION ALL SELECT 'merging', a * a + b * b + c * c FROM n
UNION ALL SELECT 'merging_heap', round(a * log2(greatest(a, 2)) + b * log2(greatest(b, 2)) + c * log2(greatest(c, 2)), 3) FROM n UNION ALL SELECT 'enumeration', a * b * c FROM n""",
    "w12_quality": f"""WITH {_sh('t', 'documents', 'doc_id', 3)}, n AS (SELECT doc_id, count(*) n FROM t GROUP BY 1), p AS (SELECT a.doc_id x, b.doc_id y, count(*) c FROM t a JOIN t b ON a.s = b.s AND a.doc_id < b.doc_id GROUP BY 1, 2),
f AS (SELECT x, y FROM p JOIN n a ON a.doc_id = x JOIN n b ON b.doc_id = y WHERE c / (a.n + b.n - c) >= 0.5), tr AS (SELECT a.doc_id x, b.doc_id y FROM documents a JOIN documents b ON a.text = b.text AND a.doc_id < b.doc_id),
q AS (SELECT (SELECT count(*) FROM f JOIN tr USING (x, y)) tp, (SELECT count(*) FROM f) predicted, (SELECT count(*) FROM tr) actual), pr AS (SELECT *, CASE WHEN predicted > 0 THEN tp / predicted ELSE 0 END p, CASE WHEN actual > 0 THEN tp / actual ELSE 0 END r FROM q)
SELECT tp, predicted, actual, round(p, 6) p, round(r, 6) r, round(CASE WHEN p + r > 0 THEN 2 * p * r / (p + r) ELSE 0 END, 6) f FROM pr""",
    "o18_rollup": "SELECT l_returnflag, l_linestatus, count(*) n, round(sum(l_quantity), 2) quantity FROM lineitem GROUP BY CUBE (l_returnflag, l_linestatus)",
}
