import random
import threading
import time

import numpy as np
import pandas as pd
import pytest
from pyspark.sql import functions as F

from typegraph_er.baselines import mdl
from typegraph_er.functions import similarity as S
from typegraph_er.functions.similarity import _jaro
from typegraph_er.functions.text import normalise_name
from typegraph_er.model import EDGES, SIMS, SolveConfig, SummaryGraph, TypedGraph
from typegraph_er.operators import decode, evaluate, objective, search, simgraph, updates
from typegraph_er.operators.components import components
from typegraph_er.operators import local
from typegraph_er.operators.solve import block_rows, blocks, init_state, resolve, summarize, whole
from typegraph_er.plans import others, products

TYPES = {"a": 4, "b": 3, "c": 3}


@pytest.fixture(scope="module")
def tiny(spark):
    """Three types of 4, 3 and 3 vertices, with edges and similarities from arithmetic."""
    v = [(t, i, f"{t}{i}") for t, n in TYPES.items() for i in range(n)]
    e = [(t, x, u, y, 1.0) for t, u in (("a", "b"), ("a", "c"), ("b", "c")) for x in range(TYPES[t]) for y in range(TYPES[u]) if (3 * x + 5 * y) % 4 == 0]
    s = [(t, x, y, ((x + y) % 5) / 10) for t, n in TYPES.items() for x in range(n) for y in range(n) if x != y and (x + y) % 5]
    g = TypedGraph(("a", "b", "c"), spark.createDataFrame(v, "vtype string, vid long, label string"), spark.createDataFrame(e, EDGES), spark.createDataFrame(s, SIMS))
    return g, e, s


def dense(state, e, s):
    """The objective from whole matrices."""
    m = state.member.toPandas()
    c = {t: np.zeros((n, n)) for t, n in TYPES.items()}
    for r in m.itertuples():
        c[r.t][r.x, r.c] = r.v
    links = {}
    for r in state.superlinks.collect():
        links.setdefault((r.t, r.u), np.zeros((TYPES[r.t], TYPES[r.u])))[r.c, r.d] = r.w
    j = sum(0.5 * w * ((c[t][x] - c[t][y]) ** 2).sum() for t, x, y, w in s)
    for t, u in (("a", "b"), ("a", "c"), ("b", "c")):
        g = np.zeros((TYPES[t], TYPES[u]))
        for a, x, b, y, w in e:
            if (a, b) == (t, u):
                g[x, y] += w
        j += ((g - c[t] @ links.get((t, u), np.zeros_like(g)) @ c[u].T) ** 2).sum()
    return j


FREE = SolveConfig(init="dense", normalize="none")


def test_expanded_objective_equals_dense(spark, tiny):
    g, e, s = tiny
    state = init_state(g, FREE)
    assert objective.joint(g, state).first().j == pytest.approx(dense(state, e, s), abs=1e-9)


def test_gain_equals_brute_force(spark, tiny):
    g, e, s = tiny
    state = init_state(g, FREE)
    before = dense(state, e, s)
    for r in search.removal_gain(g, state).collect():
        gone = spark.createDataFrame([(r.t, r.c)], "t string, c long")
        assert r.gain == pytest.approx(before - dense(search.remove(state, gone), e, s), abs=1e-9)


def test_updates_never_raise_the_objective(spark, tiny):
    g, e, s = tiny
    state = init_state(g, FREE)
    last = dense(state, e, s)
    for _ in range(2):
        for t in g.types:
            state = SummaryGraph(updates.update_members(g, state, t, FREE), state.superlinks)
            state = SummaryGraph(spark.createDataFrame(state.member.toPandas()), state.superlinks)
            now = dense(state, e, s)
            assert now <= last + 1e-9
            last = now
        state = SummaryGraph(state.member, spark.createDataFrame(updates.update_links(g, state, FREE).toPandas()))
        now = dense(state, e, s)
        assert now <= last + 1e-9
        last = now
    assert state.member.where("v < 0").count() == 0


@pytest.mark.parametrize("cfg", [SolveConfig(outer=2, inner=1, removal="top_m", top_m=2), SolveConfig(outer=1, inner=1, coupling="forward", init="dense", normalize="none", removal="min_ties", strict=True)])
def test_block_solver_equals_the_distributed_one(spark, tiny, cfg):
    g, _, _ = tiny
    s = summarize(g, cfg)
    b = local.Block(block_rows(g, whole(g)).toPandas(), g.types, cfg)
    trace = b.solve()
    assert [(t["removed"], t["sweeps"]) for t in s.trace] == [(t["removed"], t["sweeps"]) for t in trace]
    assert [t["j"] for t in s.trace] == pytest.approx([t["j"] for t in trace], abs=1e-9)
    one = {(r.t, r.x, r.c): r.v for r in s.member.where("v > 1e-12").collect()}
    two = {(r.t, r.x, r.c): r.v for r in b.frame().itertuples() if r.v > 1e-12}
    assert one.keys() == two.keys() and all(one[k] == pytest.approx(two[k], abs=1e-9) for k in one)


def test_block_gains_equal_the_distributed_ones(spark, tiny):
    g, _, _ = tiny
    cfg = SolveConfig()
    b = local.Block(block_rows(g, whole(g)).toPandas(), g.types, cfg)
    gains = b.gains()
    for r in search.removal_gain(g, init_state(g, cfg)).collect():
        assert r.gain == pytest.approx(gains[r.t][r.c], abs=1e-9)


def test_masked_products_follow_the_shorter_side(monkeypatch):
    rng = np.random.default_rng(3)
    sparse = lambda m: local.Sparse(*np.nonzero(m), m[np.nonzero(m)], m.shape[1])
    for n, k, m in ((5, 9, 4), (9, 2, 9), (1, 1, 1)):
        a, b, keep = ((rng.random(s) * (rng.random(s) < 0.5)) for s in ((n, k), (k, m), (n, m)))
        got = local.Products().dot(sparse(a), sparse(b), sparse(keep))
        assert (got.key == sparse(keep).key).all() and got.v == pytest.approx((a @ b)[np.nonzero(keep)])
    met, spread = [], local._spread
    monkeypatch.setattr(local, "_spread", lambda a, rows: met.append(spread(a, rows)) or met[-1])
    hub = np.ones((1, 3000))  # a word of 3000 super nodes
    assert (local.Products().dot(sparse(hub), sparse(np.eye(3000)), sparse(hub)).v == 1).all()
    assert sum(len(i) for _, i in met) <= 3000, "not the square of the hub's links"


def test_guard_refuses_what_raises_the_objective(spark, tiny):
    g, _, _ = tiny
    cfg = SolveConfig(tol=0.0, quantile=1.0)
    s = init_state(g, cfg)
    before = objective.joint(g, s).first().j
    new, n = search.guarded_step(g, s, cfg)
    assert objective.joint(g, new).first().j <= before and (n > 0) == (new is not s)
    veto, _ = search.step(g, s, SolveConfig(orphan_policy="veto", quantile=1.0, tol=100.0))
    assert search.orphans(s, veto).count() == 0


def test_blocks_give_every_vertex_an_entity(spark):
    """Two parts that only share a word without similarities: solved apart as together."""
    v = [("p", i, "") for i in range(6)] + [("w", i, "") for i in range(5)]
    e = [("p", x, "w", y, 1.0) for x, y in [(0, 0), (1, 0), (0, 1), (1, 1), (2, 2), (3, 2), (2, 4), (3, 4), (0, 4), (4, 3), (5, 4)]]
    s = [("p", a, b, 0.9) for a, b in [(0, 1), (1, 0), (2, 3), (3, 2)]]
    g = TypedGraph(("p", "w"), spark.createDataFrame(v, "vtype string, vid long, label string"), spark.createDataFrame(e, EDGES), spark.createDataFrame(s, SIMS))
    assert blocks(g).select("block").distinct().count() == 2
    got = {(r.t, r.x): r.entity for r in decode.assign(resolve(g, SolveConfig(outer=1, inner=1))).collect()}
    assert len(got) == 11 and got["p", 0] == got["p", 1] != got["p", 2] == got["p", 3]
    assert all(got["w", i] == i for i in range(5)) and got["p", 4] == 4
    far = {(r.t, r.x): r.entity for r in decode.assign(resolve(g, SolveConfig(outer=1, inner=1), most=0)).collect()}
    assert far == got


def test_quality_counts(spark):
    a = spark.createDataFrame([("p", i, e) for i, e in enumerate([1, 1, 2, 2, 2])], "t string, x long, entity long")
    t = spark.createDataFrame([("p", i, e) for i, e in enumerate([7, 7, 7, 8, 8])], "t string, x long, entity long")
    r = evaluate.pairs(a, t).first()
    assert (r.tp, r.predicted, r.actual) == (2, 4, 4)
    assert r.f == pytest.approx(0.5)


def test_quality_methods_run_beside_each_other(spark):
    together = threading.Barrier(2, timeout=60)
    a = spark.createDataFrame([("p", 1, 1), ("p", 2, 1), ("p", 3, 3)], "t string, x long, entity long")
    truth = spark.createDataFrame([("p", 1, 1, "A"), ("p", 2, 1, "B"), ("p", 3, 3, "A")], "t string, x long, entity long, source string")
    rows = products.quality_rows({k: lambda: (together.wait(), a)[1] for k in ("one", "two")}, truth, "cross_source").collect()
    assert [(r.method, r.tp, r.predicted, r.actual) for r in rows] == [("one", 1, 1, 1), ("two", 1, 1, 1)]


def test_components(spark):
    e = [(i, i + 1) for i in range(1, 40)] + [(100, 101), (102, 101), (5, 5), (None, 3)]
    got = {r.id: r.component for r in components(spark.createDataFrame(e, "a long, b long")).collect()}
    assert got == {i: 1 for i in range(1, 41)} | {100: 100, 101: 100, 102: 100}
    assert components(spark.createDataFrame([], "a long, b long")).count() == 0


def test_soft_jaccard_pairs_words_one_to_one(spark):
    d = spark.createDataFrame([(["abcdefgh", "abcdefgx"], ["abcdefgy"]), (["a", "b"], ["a", "b"]), (None, ["a"]), ([], [])], "a array<string>, b array<string>")
    r = [x.s for x in d.select(S.soft_jaccard(F.col("a"), F.col("b")).alias("s")).collect()]
    assert r[0] == pytest.approx(1 / 2) and r[1] == 1 and pd.isna(r[2]) and r[3] == 0
    assert S._best_winklers(pd.Series([["x", "martha"], None]), pd.Series([["marhta"], ["a"]]))[0] == pytest.approx(0.961111, abs=1e-6)


def test_deletion_keys_find_words_an_edit_apart(spark):
    from typegraph_er.operators import candidates

    d = spark.createDataFrame([(1, "almond"), (2, "amond"), (3, "almonds"), (4, "antique"), (5, "abc"), (6, "abd")], "x long, label string")
    assert {(r.x, r.y) for r in candidates.deletions(d).collect()} == {(1, 2), (1, 3)}


def test_neighbour_sums_tie_in_any_order(spark):
    """Pairs whose common neighbours have the same degrees have the same similarity, to the last bit."""
    rng = random.Random(11)
    linked = [(x, y) for x in range(40) for y in range(60) if rng.random() < 0.25]
    rng.shuffle(linked)
    degree = {z: sum(y == z for _, y in linked) for z in range(60)}
    near = {x: {y for p, y in linked if p == x} for x in range(40)}
    v = [("p", x, "") for x in range(40)] + [("w", y, "") for y in range(60)]
    g = TypedGraph(("p", "w"), spark.createDataFrame(v, "vtype string, vid long, label string"), spark.createDataFrame([("p", x, "w", y, 1.0) for x, y in linked], EDGES))
    got = {}
    for r in simgraph.weighted_common_neighbours(g, "p", None).collect():
        kinds = sorted(degree[z] for z in near[r.x] & near[r.y])
        assert r.s == pytest.approx(sum(1 / np.log(d) for d in kinds), abs=1e-9)
        got.setdefault(tuple(kinds), set()).add(r.s)
    assert max(map(len, got.values())) == 1 and len(got) > 100


def test_nearest_vectors_of_thousands_of_copies(spark):
    """Brute force with ties by id; vectors without a direction have no neighbours. 10 million pairs."""
    from typegraph_er.operators import candidates

    rng = np.random.default_rng(4)
    v = np.repeat(rng.normal(size=(500, 8)).astype(np.float32), 20, axis=0)
    rows = [(i, [float(c) for c in x]) for i, x in enumerate(v)] + [(20_000, [0.0] * 8), (20_050, None), (20_100, [None] * 8), (20_150, [float("nan")] * 8), (20_200, [1.0]), (20_250, [])]
    d = spark.createDataFrame(rows, "y long, v array<double>").repartition(5)
    began = time.perf_counter()
    got = candidates.nearest(d.where("y % 10 = 0").select(F.col("y").alias("x"), F.col("v").alias("u")), d, 25).collect()
    assert time.perf_counter() - began < 60
    assert {r.x for r in got} == {i for i in range(0, 10_000, 10)} and len(got) == 25_000
    unit = (v / np.linalg.norm(v.astype(float), axis=1)[:, None])[::20]
    near = {(r.x, r.y) for r in got}
    for x in range(0, 10_000, 970):
        s = unit @ unit[x // 20]
        other = np.argsort(-s)[1]
        want = [y for y in range(x // 20 * 20, x // 20 * 20 + 20) if y != x] + list(range(other * 20, other * 20 + 6))
        assert {y for p, y in near if p == x} == set(want)


def test_author_quality_counts_what_pairs_give(spark, monkeypatch):
    """Counted without a row a pair, also where a name's score depends on which reference comes first."""
    from typegraph_er.baselines import matchers
    from typegraph_er.plans import citations

    rng = random.Random(6)
    names = ["a lee", "b lee", "lee", "ab lee", "a may", "c may", "may"]
    refs = [(9 * cite + k, rng.randrange(6), cite, k, rng.choice(names)) for cite in range(70) for k in range(rng.randrange(1, 6))]
    d = spark.createDataFrame([(*r[:4], r[4], r[4]) for r in refs], "ref long, entity long, cite long, k long, written string, name string")
    rules = {"flat": matchers.AUTHOR, "conj": matchers.AUTHOR_CONJUNCTIVE_MO, "mo": matchers.AUTHOR_WEIGHTED_MO}
    lopsided = lambda a, b: F.when(a == b, 1.0).when((a == "lee") & (b == "ab lee"), 0.5).otherwise(0.9)
    for measure in (S.jaro_winkler, lopsided):
        monkeypatch.setattr(S, "jaro_winkler", measure)
        pairs = citations.author_scores(d).toPandas()
        entity = {r[0]: r[1] for r in refs}
        got = {r.method: r for r in citations.author_quality(d, rules).collect()}
        for k, rule in rules.items():
            want = {(r.x, r.y) for r in matchers.match(spark.createDataFrame(pairs, "x long, y long, name double, coauthors double").replace(float("nan"), None), rule).collect()}
            assert (got[k].predicted, got[k].tp) == (len(want), sum(entity[x] == entity[y] for x, y in want)) and got[k].tp
            assert got[k].actual == sum(entity[x[0]] == entity[y[0]] for i, x in enumerate(refs) for y in refs[:i])
    monkeypatch.setattr(citations, "author_scores", None)  # the query lists no pairs
    citations.author_quality(d, rules)


def test_fixed_solve_broadcasts_no_memberships(spark):
    """State of many rows and few values is small in compressed files; the planner must not send it through the driver."""
    from typegraph_er.operators import solve

    n = 100_000
    v = spark.range(n).selectExpr("'a' as vtype", "id as vid", "'' as label").unionByName(spark.range(3).selectExpr("'b' as vtype", "id as vid", "'' as label"))
    e = spark.range(n).selectExpr("'a' as t", "id as x", "'b' as u", "id % 3 as y", "1.0d as w")
    g = TypedGraph(("a", "b"), v, e, spark.createDataFrame([], SIMS))
    cfg = SolveConfig(inner=1, tol=0.0)
    s = solve.summarize_fixed(g, solve.fixed_start(g, {"a": 4, "b": 2}, cfg), cfg)
    assert s.member.count() == 4 * n + 6
    size = s.member.select("x", "c")._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()
    assert int(str(size)) > 4 * n * 12


def test_measures(spark):
    assert _jaro("martha", "marhta") == pytest.approx(0.944444, abs=1e-6)
    assert _jaro("", "a") == 0 and _jaro("a", "a") == 1
    d = spark.createDataFrame([("kitten", "sitting", 10.0, 8.0), ("a", None, None, 1.0)], "a string, b string, p double, q double")
    r = d.select(S.edit(F.col("a"), F.col("b")).alias("e"), S.numeric(F.col("p"), F.col("q")).alias("n"), S.qgram(F.col("a"), F.col("b")).alias("g"), S.jaro_winkler(F.col("a"), F.col("b")).alias("w")).collect()
    assert r[0].e == pytest.approx(1 - 3 / 7) and r[0].n == pytest.approx(0.8)
    assert r[1].e is None and r[1].n is None and r[1].g is None and pd.isna(r[1].w)
    names = spark.createDataFrame([("Ada Lovelace",), ("Lovelace, Ada",), ("A. Lovelace",), ("Lvelace",)], "n string").select(normalise_name(F.col("n")).alias("n")).collect()
    assert [x.n for x in names] == ["a lovelace"] * 3 + ["lvelace"]


def test_entry_module_lists_queries():
    import __spark_entry__ as e

    assert set(e.oracle_sql()) <= set(e.queries())


def test_shingle_pairs_of_large_groups(spark):
    rng = random.Random(5)
    base = [f"w{chr(97 + i % 26)}{chr(97 + i // 26)}" for i in range(60)]
    base = ["".join(c for c in w if c.isalpha()) for w in base]
    texts = [" ".join(base)] * 40
    for _ in range(35):
        w = list(base)
        w[rng.randrange(60)] = "other"
        texts.append(" ".join(w))
    texts += [" ".join(base[:20]), " ".join(base[:45]), "one two three", "one two", "", None]
    sets = {i: {tuple(w[k : k + 3]) for k in range(len(w) - 2)} for i, t in enumerate(texts) if (w := (t or "").split())}
    want = {(x, y): round(j, 6) for x in sets for y in sets if x < y and sets[x] | sets[y] and (j := len(sets[x] & sets[y]) / len(sets[x] | sets[y])) >= 0.5}
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    got = others.similar_sets(others.shingle_sets(docs), 0.5).collect()
    assert len(got) == len(want) and {(r.x, r.y): round(r.j, 6) for r in got} == want


def test_offers_of_equal_words_are_one_class(spark, monkeypatch):
    """Candidates are sought between distinct word sets only."""
    from typegraph_er.operators import candidates
    from typegraph_er.plans import products

    rows = [(i, ["red", "lamp", "large"] + (["new"] if i % 2 else []), None) for i in range(60)]
    d = spark.createDataFrame(rows, "rid long, description array<string>, manufacturer string").withColumn("title", F.lit("acme"))
    monkeypatch.setattr(products, "offers", lambda *_: d)
    seen, prefix = [], candidates.prefix
    monkeypatch.setattr(candidates, "prefix", lambda t, c: seen.append(t.select("x").distinct().count()) or prefix(t, c))
    got = {(r.x, r.y) for r in products.o39_prefix(spark, "").collect()}
    assert got == {(x, y) for x in range(60) for y in range(x + 1, 60)} and seen == [2]


def test_similar_text_quality_counts_copies(spark, monkeypatch):
    """Two million pairs of copies are counted without listing them."""
    base = "one two three four five six seven eight nine ten"
    texts = [base] * 1500 + [base.upper()] * 500 + [base + " eleven"] * 40 + ["lone words"] * 30 + [None, None]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    monkeypatch.setattr(others, "similar_sets", None)
    pairs = lambda n: n * (n - 1) // 2
    r = others.similar_text_quality(docs).first()
    tp = pairs(1500) + pairs(500) + pairs(40)
    assert (r.tp, r.predicted, r.actual) == (tp, pairs(2040), tp + pairs(30))


def test_description_length_rounds_equal_brute_force(spark):
    rng = random.Random(3)
    linked = sorted({(x, y) for x in range(9) for y in range(5) if rng.random() < 0.45} | {(0, 1), (1, 1), (0, 2), (1, 2)})
    e = spark.createDataFrame([("a", x, "b", y, 1.0) for x, y in linked], EDGES)
    v = spark.createDataFrame([("a", x, "") for x in range(9)] + [("b", y, "") for y in range(5)], "vtype string, vid long, label string")
    got = {(r.t, r.x): r.entity for r in mdl.summarize(e, v, rounds=2, max_degree=3).collect()}

    both = [(("a", x), ("b", y)) for x, y in linked] + [(("b", y), ("a", x)) for x, y in linked]
    own = {("a", x): x for x in range(9)} | {("b", y): y for y in range(5)}

    def links(c, members):
        """Cost of the cluster's links, each other cluster as it is."""
        n, total = {}, 0
        for p, q in both:
            if p[0] == c[0] and own[p] in members:
                n[q[0], own[q]] = n.get((q[0], own[q]), 0) + 1
        size = sum(k[0] == c[0] and w in members for k, w in own.items())
        for (u, d), k in n.items():
            total += min(k, size * sum(o[0] == u and w == d for o, w in own.items()) - k + 1)
        return total, set(n)

    for _ in range(2):
        gains = {}
        for t in "ab":
            live = sorted({w for k, w in own.items() if k[0] == t})
            near = {c: links((t, c), {c}) for c in live}
            degree = {d: sum(d in near[c][1] for c in live) for d in set().union(*(s for _, s in near.values()))}
            for c in live:
                for c2 in live:
                    if c < c2 and any(degree[d] <= 3 for d in near[c][1] & near[c2][1]):
                        saved = 1 - links((t, c), {c, c2})[0] / (near[c][0] + near[c2][0])
                        if saved > 0:
                            gains[t, c, c2] = saved
        best = {}
        for (t, c, c2), s in gains.items():
            for k in (c, c2):
                best[t, k] = min(best.get((t, k), (0.0, 0, 0)), (-s, c, c2))
        for t, c, c2 in gains:
            if best[t, c][1:] == (c, c2) == best[t, c2][1:]:
                own = {k: c if k[0] == t and w == c2 else w for k, w in own.items()}
    assert got == own and len({(t, w) for (t, _), w in got.items()}) < 14


def test_description_length_leaves_out_pairs_that_cost_more_than_they_save(spark, monkeypatch):
    """A word of all records has no pair with words of two records once those are merged."""
    linked = [(r, w) for r in range(40) for w in (100, 200 + r // 2, 300 + r // 2)]
    e = spark.createDataFrame([("a", x, "b", y, 1.0) for x, y in linked], EDGES)
    v = spark.createDataFrame([("a", x, "") for x in range(40)] + [("b", y, "") for y in {y for _, y in linked}], "vtype string, vid long, label string")
    listed, cut = [], mdl.cut

    def seen(df):
        out = cut(df)
        if "saved" in df.columns:
            listed.append({r.t: r["count"] for r in out.groupBy("t").count().collect()})
        return out

    monkeypatch.setattr(mdl, "cut", seen)
    got = {(r.t, r.x): r.entity for r in mdl.summarize(e, v, rounds=2, max_degree=50).collect()}
    assert got == {("a", r): r - r % 2 for r in range(40)} | {("b", 100): 100} | {("b", w + i): 200 + i for w in (200, 300) for i in range(20)}
    assert listed[0] == {"a": 40 * 39 // 2, "b": 20 + 40} and listed[1] == {"a": 20 * 19 // 2}


@pytest.mark.parametrize("most", [8, 1 << 20])
def test_description_length_pairs_of_hubs_and_batches(most):
    """Neighbours split over batches, one of them far beyond max_degree, of two types: the pairs of brute force."""
    import pyarrow as pa

    rng = random.Random(5)
    rows = [("ab"[x % 2], x, "w", d, 1, 1, 1) for d in range(12) for x in range(30) if d == 4 or rng.random() < 0.1]
    rows.sort(key=lambda r: (r[3], r[2], r[0], r[1]))
    full = [(*r, 0, 9) for r in rows]
    batches = [pa.RecordBatch.from_pylist([dict(zip(mdl.LINKED, r)) for r in full[i : i + 3]]) for i in range(0, len(full), 3)]
    got = {}
    for b in mdl._pairs(10, most)(iter(batches)):
        for r in b.to_pylist():
            got[r["t"], r["c"], r["c2"]] = got.get((r["t"], r["c"], r["c2"]), 0) + r["saved"]
    want = {}
    for d in set(range(12)) - {4}:
        near = [r for r in rows if r[3] == d]
        for p in near:
            for q in near:
                if p[0] == q[0] and p[1] < q[1] and len(near) <= 10:
                    want[p[0], p[1], q[1]] = want.get((p[0], p[1], q[1]), 0) + 1
    assert got == want and want


def test_largest_citation_block_goes_to_one_task_with_short_plans():
    """737318 rows at sf0.1: a block's solve, its places in four bytes each, with the sums of whole matrices."""
    import inspect

    from typegraph_er.operators import solve
    from typegraph_er.operators.local import Products, Sparse

    assert inspect.signature(solve.resolve).parameters["most"].default >= 737_318
    rng, ops = np.random.default_rng(2), Products()
    full = [np.where(rng.random((6, 6)) < 0.5, rng.random((6, 6)), 0.0) for _ in range(3)]
    a, b, keep = (Sparse(*np.nonzero(m), m[np.nonzero(m)], 6) for m in full)
    for k in (None, keep):
        got = ops.dot(a, b, k)
        assert np.allclose(got.v, (full[0] @ full[1])[got.r, got.c])
    assert {p.dtype for plan in ops.plans.values() for p in plan[:3]} == {np.dtype(np.int32)}


def test_registered_solves_go_on_until_no_super_node_can_go():
    """A graph takes more than four rounds of five sweeps; without a limit none is left to remove."""
    import pandas as pd

    from typegraph_er.plans import citations, products

    assert products.ROUNDS.outer is None and products.ROUNDS.inner is None and citations.ROUNDS is products.ROUNDS
    n, w, rng = 90, 60, np.random.default_rng(4)
    near = [(x, x + d) for x in range(n) for d in (1, 2) if x + d < n and x // 3 == (x + d) // 3] + [(int(a), int(b)) for a, b in rng.integers(0, n, (n // 3, 2)) if a != b]
    rows = [("a", p, "a", q, 1.0) for a, b in sorted({(min(k), max(k)) for k in near}) for p, q in ((a, b), (b, a))] + [("a", x, "a", x, 0.0) for x in range(n)]
    rows += [("a", x, "b", y, 1.0) for x in range(n) for y in sorted({int(v) for v in rng.integers(0, w, 2)} | {w + x // 3, 2 * w + x // 3})]
    pdf = pd.DataFrame(rows, columns=["t", "x", "u", "y", "s"])
    short, whole_ = (local.Block(pdf, ("a", "b"), c) for c in (SolveConfig(outer=4, inner=5), products.ROUNDS))
    short.solve()
    trace = whole_.solve()
    assert len(trace) > 4 and max(t["sweeps"] for t in trace) > 5 and trace[-1]["removed"] == 0
    assert whole_.search() == 0
    assert whole_.objective() < short.objective() and len(np.unique(whole_.c["a"].c)) < len(np.unique(short.c["a"].c))


def test_products_keep_a_result_only_for_the_same_values():
    rng, ops = np.random.default_rng(6), local.Products()
    full = [rng.random((5, 5)) * (rng.random((5, 5)) < 0.6) for _ in range(2)]
    a, b = (local.Sparse(*np.nonzero(m), m[np.nonzero(m)], 5) for m in full)
    first = ops.dot(a, b)
    assert ops.dot(a, b) is first and ops.flip(a, 5) is ops.flip(a, 5)
    c = local.Sparse.of(a.key, a.r, a.c, 2 * a.v, 5)
    assert ops.dot(c, b).v == pytest.approx(2 * first.v) and ops.flip(c, 5).v == pytest.approx(2 * ops.flip(a, 5).v)


def test_entity_counts_follow_the_search_round_by_round(spark, tiny):
    """Super nodes left and occupied after each round, the last round's as in the result; parts that end early keep theirs."""
    from typegraph_er.operators import decode, evaluate, solve

    g, _, _ = tiny
    cfg = SolveConfig(outer=3, inner=2, tol=0.0, quantile=0.3)
    for most in (1_000_000, 0):
        member, counts = solve.resolve_counted(g, cfg, most)
        rows = {(r.round, r.t): (r.p, r.found) for r in counts.collect()}
        last = max(k for k, _ in rows)
        assert rows.keys() == {(k, t) for k in range(last + 1) for t in g.types} and last > 0
        for t in g.types:
            m = member.where(F.col("t") == t)
            assert rows[last, t] == (m.select("c").distinct().count(), decode.assign(m).select("entity").distinct().count())
            assert all(rows[k + 1, t][0] <= rows[k, t][0] for k in range(last))
    rounds = spark.createDataFrame([("a", 1, 0, 5, 4), ("a", 1, 1, 3, 3), ("a", 2, 0, 7, 7), ("a", 2, 1, 7, 6), ("a", 2, 2, 6, 6)], "t string, block long, round int, p long, found long")
    alone = spark.createDataFrame([("a", 90), ("b", 91), ("b", 92)], "t string, x long")
    got = solve._by_round(rounds, alone)
    truth = spark.createDataFrame([("a", 1, 1), ("a", 2, 1), ("a", 3, 2)], "t string, x long, entity long")
    assert {tuple(r) for r in evaluate.round_errors(got, truth).collect()} == {(0, "a", 13, 12, 2, 10), (1, "a", 11, 10, 2, 8), (2, "a", 10, 10, 2, 8), *((k, "b", 2, 2, None, None) for k in range(3))}


def test_description_length_takes_pairs_of_every_word(spark, monkeypatch):
    """Records that share nothing but words of more than 50 records merge with those of the same words."""
    from itertools import combinations

    from typegraph_er.plans import products

    titles = [" ".join(c) for c in combinations("abcdefghi", 3)]  # each letter in 28 of 84
    d = spark.createDataFrame([(2 * i + k, t, None, []) for i, t in enumerate(titles) for k in (0, 1)], "rid long, title string, manufacturer string, description array<string>")
    monkeypatch.setattr(products, "offers", lambda *_: d)
    got = {r.x: r.entity for r in products.b8_mdl(spark, "").where("t = 'product'").collect()}
    assert len(got) == 168 and all(got[2 * i] == got[2 * i + 1] for i in range(84))
