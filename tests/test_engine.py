"""The shape index and engine against brute force on small random graphs and the hand-made example."""

import random

import pytest

from shapegraph.operators import baselines, bisim, index_graph, match_classes, shape_match
from shapegraph.plans import advisor, costs, prune
from shapegraph.plans.engine import ShapeEngine
from shapegraph.plans.query import Atom, PatternQuery, classify, is_constant, parse_bgp, parse_pattern
from shapegraph.plans.scope import LabelScope
from shapegraph.plans.workload import QUERIES

EXAMPLE = [("m1", "mentors", "s2"), ("m3", "mentors", "s4"), ("m5", "mentors", "s6")] + [(f"{a}", "employedBy", b) for a, b in (("m1", "i1"), ("s2", "i1"), ("s4", "i1"), ("m3", "i2"), ("m5", "i2"), ("s6", "i2"))]
EXAMPLE += [("i1", "label", '"North"'), ("i2", "label", '"South"')] + [(f"s{i}", "wrote", f"a{i}") for i in (2, 4, 6)] + [(f"s{i}", "wrote", f"j{k}") for k, i in enumerate((2, 4, 6), 1)] + [("g9", "wrote", f"j{k}") for k in (1, 2, 3)]
SCOPE = LabelScope.of(("employedBy", "mentors", "wrote"), ("employedBy", "wrote"))


def frame(spark, triples):
    return spark.createDataFrame(sorted(set(triples)), "s string, p string, o string")


def brute_blocks(triples, scope):
    """Greatest fixpoint straight from the definition: drop pairs that one vertex can't answer for the other."""
    vs = sorted({v for s, _, o in triples for v in (s, o)})
    related = {(v, w) for v in vs for w in vs}

    def answers(v, w):
        for s, p, o in triples:
            if p in scope.forward and s == v and not any(a == w and q == p and (o, b) in related for a, q, b in triples):
                return False
            if p in scope.backward and o == v and not any(b == w and q == p and (s, a) in related for a, q, b in triples):
                return False
        return True

    while True:
        bad = {(v, w) for v, w in related if not (answers(v, w) and answers(w, v))}
        if not bad:
            return {v: min(w for w in vs if (v, w) in related) for v in vs}
        related -= bad


def brute_answers(triples, q):
    found = [{}]
    for a in q.atoms:
        following = []
        for m in found:
            for s, p, o in triples:
                if p != a.p:
                    continue
                n = dict(m)
                if all(x == t if is_constant(x) else n.setdefault(x, t) == t for x, t in ((a.s, s), (a.o, o))):
                    following.append(n)
        found = following
    return {tuple(m[v] for v in q.head) for m in found}


def random_graph(rng, n=9, labels="pqr"):
    return sorted({(f"v{rng.randrange(n)}", rng.choice(labels), f"v{rng.randrange(n)}") for _ in range(rng.randrange(6, 18))})


def blocks_of(df):
    return {r["v"]: r["block"] for r in df.collect()}


def test_example_by_hand(spark):
    t = frame(spark, EXAMPLE)
    ix = index_graph.ShapeIndex.build(t, SCOPE)
    groups = {}
    for v, b in blocks_of(ix.blocks).items():
        groups.setdefault(b, set()).add(v)
    assert sorted(map(sorted, groups.values())) == sorted(map(sorted, [{"m1", "m3", "m5"}, {"s2", "s4", "s6"}, {"i1", "i2"}, {"a2", "a4", "a6"}, {"j1", "j2", "j3"}, {"g9"}, {'"North"', '"South"'}]))
    assert ix.stable and ix.sizes[-1] == 7
    q = parse_pattern('x,y <- employedBy(x,u), employedBy(y,u), label(u,"North"), mentors(y,x), wrote(x,z)')
    assert shape_match.match(q, ix).count() == 2
    p = prune.core(q, SCOPE)
    assert len(p.core) == 4 and [str(a) for a, _ in p.order] == ["wrote(x,z)"]
    assert shape_match.match_core(p, ix).count() == 1
    engine = ShapeEngine(ix)
    for strategy in ("setwise", "classes", "per_match"):
        assert [tuple(r) for r in engine.run(q, strategy=strategy).collect()] == [("s2", "m1")]
    assert "wrote(x,z)" in engine.explain(q)


@pytest.mark.parametrize("seed", range(6))
def test_refinement_equals_the_definition(spark, seed):
    rng = random.Random(seed)
    triples = random_graph(rng)
    t = frame(spark, triples)
    scope = LabelScope.of(rng.sample("pqr", rng.randrange(0, 4)), rng.sample("pqr", rng.randrange(0, 4)))
    want = brute_blocks(triples, scope)
    for mode in ("signature", "frontier"):
        found = bisim.refine(t, scope, mode=mode)
        assert found.stable and blocks_of(found.table) == want, (scope, mode)
    assert bisim.unstable(t, found.table, scope).count() == 0
    seeded = bisim.refine(t, scope, seed=found.table)
    assert blocks_of(seeded.table) == want


@pytest.mark.parametrize("seed", range(5))
def test_all_strategies_answer_as_brute_force(spark, seed):
    rng = random.Random(100 + seed)
    triples = random_graph(rng, 8)
    t = frame(spark, triples)
    scope = LabelScope.of(rng.sample("pqr", 2), rng.sample("pqr", rng.randrange(0, 3)))
    ix = index_graph.ShapeIndex.build(t, scope)
    engine = ShapeEngine(ix, baselines.PerProperty(t))
    names = ["x", "y", "z", "w"]
    for _ in range(2):
        atoms = tuple({Atom(rng.choice("pqr"), rng.choice(names), rng.choice(names)) for _ in range(rng.randrange(1, 4))})
        used = sorted({v for a in atoms for v in a.ends})
        q = PatternQuery(tuple(rng.sample(used, rng.randrange(1, len(used) + 1))), atoms)
        want = brute_answers(triples, q)
        p = prune.core(q, scope)
        rebuilt = [a for tree in p.trees for a in tree.atoms]
        assert sorted(map(str, rebuilt)) == sorted(str(a) for a, _ in p.order)
        assert all(prune.is_tree_shaped(tree.atoms, tree.root, scope) for tree in p.trees)
        for run in (engine.run(q), engine.run(q, strategy="classes"), engine.run(q, prune_trees=False), engine.run(q, layout="per_property"), baselines.TripleTable(t).run(q), baselines.PropertyTables(t).run(q)):
            assert {tuple(r) for r in run.collect()} == want, (str(q), scope)
        assert engine.ask(q) == bool(want)


def test_capped_index_prunes_only_so_deep(spark):
    chain = [(f"v{i}", "p", f"v{i + 1}") for i in range(5)] + [("u0", "p", "u1")]
    t = frame(spark, chain)
    ix = index_graph.ShapeIndex.build(t, LabelScope.of("p"), max_rounds=1)
    q = parse_pattern("x <- p(x,a), p(a,b), p(b,c)")
    assert not ix.stable and len(prune.core(q, ix.scope, ix.max_depth).core) == 2
    assert {r["x"] for r in ShapeEngine(ix).run(q).collect()} == {"v0", "v1", "v2"}


def test_pruning_rules():
    scope = LabelScope.of(("f",), ("b",))
    left = lambda text: [str(a) for a in prune.core(parse_pattern(text), scope).core]
    assert left("x <- f(x,y)") == [] and left("x <- b(y,x)") == []
    assert left("x <- b(x,y)") == ["b(x,y)"] and left("x <- f(y,x)") == ["f(y,x)"]
    assert left("x y <- f(x,y)") == ["f(x,y)"] and left('x <- f(x,"c")') == ['f(x,"c")']
    assert left("x <- f(x,y), b(x,y)") == ["f(x,y)", "b(x,y)"] and left("x <- f(x,x)") == ["f(x,x)"]
    assert left("x <- f(x,y), f(y,z)") == [] and left(" <- f(x,y)") == []
    assert left("x <- f(x,y), f(y,z), f(z,x), f(x,w)") == ["f(x,y)", "f(y,z)", "f(z,x)"]


def test_query_texts_and_classes():
    q = parse_bgp('PREFIX k: <kind:> SELECT ?x WHERE { ?x <p> k:1 . ?x <q> "a b" }')
    assert q.head == ("x",) and [str(a) for a in q.atoms] == ["p(x,kind:1)", 'q(x,"a b")']
    with pytest.raises(ValueError):
        parse_pattern("z <- p(x,y)")
    with pytest.raises(ValueError):
        parse_bgp("SELECT ?x WHERE { ?x ?p ?y }")
    classes = {n: classify(q) for n, q in QUERIES.items()}
    assert classes["C1"] == "atom" and classes["C6"] == "path" and classes["C8"] == "star" and classes["C10"] == "tree" and classes["C13"] == "graph" and classes["K14"] == "graph"


def test_measures_and_advice(spark):
    t = frame(spark, EXAMPLE)
    coarse, fine = (index_graph.ShapeIndex.build(t, s) for s in (LabelScope.none(), SCOPE))
    a, b = costs.index_measures(coarse), costs.index_measures(fine)
    assert b["edgemaxdata"] <= b["edgemax"] and a["edgemax"] == b["edgemax"] and b["index_edges"] <= b["data_edges"] and a["edgemaxidx"] <= b["edgemaxidx"]
    q = parse_pattern("x <- employedBy(x,u), wrote(x,z)", "q")
    assert advisor.advise([q]) == LabelScope.of(("employedBy", "wrote"))
    assert set(advisor.prunable_parts([q])) == {"(+employedBy,+wrote)"}
    p = prune.core(parse_pattern("x u <- employedBy(x,u), wrote(x,z)"), SCOPE)
    counts = match_classes.class_counts(p, shape_match.match_core(p, fine), list(p.core))
    assert counts == [1]


def test_save_and_load(spark, tmp_path):
    ix = index_graph.ShapeIndex.build(frame(spark, EXAMPLE), SCOPE)
    ix.save(f"file://{tmp_path}/ix")
    again = index_graph.ShapeIndex.load(spark, f"file://{tmp_path}/ix")
    assert again.scope == SCOPE and ShapeEngine(again).run("x <- wrote(x,z)").count() == 4


def test_budget_holds_for_the_stable_index(spark):
    """A chain has few blocks after three rounds and one a vertex when stable."""
    chain = frame(spark, [(f"v{i}", "p", f"v{i + 1}") for i in range(8)])
    workload = [parse_pattern("x <- p(x,y)")]
    for ratio in (0.6, 1.0):
        scope = advisor.advise_with_budget(workload, chain, ratio)
        assert bool(scope.forward) == (ratio == 1.0)
        built = index_graph.ShapeIndex.build(chain, scope)
        assert built.edges.count() <= ratio * 8


def test_matches_beyond_one_batch(spark):
    """Class by class and match by match give whole answers where the index has more matches than a batch."""
    ix = index_graph.ShapeIndex.build(frame(spark, [(f"{c}{i}", "p", f"{c}{i + 1}") for c in "ab" for i in range(8)]), LabelScope.of("p"))
    q = parse_pattern("x y <- p(x,y)")
    p = prune.core(q, LabelScope.none())
    matches = shape_match.match_core(p, ix)
    want = sorted(tuple(r) for r in match_classes.evaluate_setwise(p, matches, ix, list(p.core)).collect())
    assert matches.count() > 6 and len(want) == 16
    for run, limit in ((match_classes.evaluate, "max_classes"), (match_classes.per_match, "max_matches")):
        for most in (3, matches.count()):
            assert sorted(tuple(r) for r in run(p, matches, ix, list(p.core), **{limit: most}).collect()) == want


def test_matches_on_the_driver_equal_joined_ones(spark, monkeypatch):
    """Above the bound of the driver's copy the same matches come from joins, and the same answers."""
    rng = random.Random(77)
    triples = random_graph(rng, 8)
    t = frame(spark, triples)
    engine = ShapeEngine(index_graph.ShapeIndex.build(t, LabelScope.of("pq", "r")))
    queries = [parse_pattern(x) for x in ("x y <- p(x,y), q(y,z), r(w,x)", f"x <- p(x,{triples[0][2]}:0), q(x,y)", "x <- p(x,x), r(x,y), r(z,y)")]
    for q in queries:
        p = prune.core(q, engine.index.scope)
        local = shape_match.match_core_local(p, engine.index)
        assert {tuple(r) for r in local.itertuples(index=False)} == {tuple(r) for r in shape_match.match_core(p, engine.index).collect()}
    with monkeypatch.context() as m:
        m.setattr(index_graph, "LOCAL_EDGES", -1)
        large = ShapeEngine(index_graph.ShapeIndex(**{k: getattr(engine.index, k) for k in ("scope", "blocks", "edges", "layout", "rounds", "stable", "sizes")}))
        assert large.index.local_edges() is None
        for q in queries:
            assert {tuple(r) for r in large.run(q).collect()} == {tuple(r) for r in engine.run(q).collect()} == brute_answers(triples, q)


def test_heads_that_meet_are_paired_once(spark, monkeypatch):
    """Every way of storing triples gives all pairs, small classes or many, few keys or many, without a shuffle of pairs."""
    rng = random.Random(1)
    triples = sorted({(f"v{rng.randrange(14)}", rng.choice("pq"), f"w{rng.randrange(5)}") for _ in range(60)} | {("v1", "q", "v1"), ("v1", "p", "v1"), ("v:a", "q", "w1"), ("v:a", "p", "1:b")})
    df = frame(spark, triples)
    stored = [baselines.PerProperty(df, write=False), baselines.TripleTable(df), baselines.SixOrders(df), baselines.MergeJoined(df, "meeting")]
    queries = [parse_pattern(t) for t in ("a b <- p(a,h), p(b,h), q(a,l), q(b,l)", "b a <- p(a,h), q(b,h)", "a b <- p(a,h), q(a,a), q(b,h), p(h,b)")]
    assert all(map(baselines.meeting_stars, queries)) and not any(baselines.meeting_stars(parse_pattern(t)) for t in ("a b <- p(a,b)", "a b <- p(a,h), p(b,h), q(h,l)", "a b h <- p(a,h), p(b,h)", "a b <- p(a,h), q(b,l)"))
    for most in (2, 256):
        monkeypatch.setattr(baselines, "MOST_KEYS", most)
        monkeypatch.setattr(baselines, "CHUNK", most)
        for q, way in [(q, stored[0]) for q in queries] + [(queries[0], way) for way in stored[1:] if most == 256]:
            got = way.run(q)
            rows = [tuple(r) for r in got.collect()]
            assert len(rows) == len(set(rows)) and set(rows) == brute_answers(triples, q)
            if most == 256:
                assert f"keys=[{q.head[0]}#" not in got._jdf.queryExecution().executedPlan().toString()


def test_parts_of_an_index_are_made_when_asked_for(spark, monkeypatch):
    """Blocks need neither edges nor a layout, edges no layout."""
    written = []
    monkeypatch.setattr(index_graph, "write_shape", lambda *args, real=index_graph.write_shape, **more: (written.append("layout"), real(*args, **more))[1])
    monkeypatch.setattr(index_graph, "edges_of", lambda *args, real=index_graph.edges_of: (written.append("edges"), real(*args))[1])
    index = index_graph.ShapeIndex.build(frame(spark, EXAMPLE), SCOPE)
    assert index.blocks.count() == 17 and not written
    assert index.edges.count() == 7 and written == ["edges"]
    assert index.layout.count() == index.layout.count() == len(EXAMPLE) and written == ["edges", "layout"]


def test_triples_made_distinct_by_columns_are_a_set(spark):
    """Repeated rows, rules that give the same triples, ends that aren't one column and nulls."""
    from shapegraph.sources import mapping

    rows = spark.createDataFrame([(1, 2, "x"), (1, 2, "x"), (1, 3, None), (None, 3, "x")], "a long, b long, c string")
    rule = lambda label, s, o, where="true": mapping.EdgeRule(label, "t", s, o, where)
    a, b = mapping.resource("n", "a"), mapping.resource("m", "b")
    rules = (rule("p", a, b), rule("q", a, b), rule("q", a, b, "b = 2"), rule("r", a, mapping.literal("c")), rule("r", mapping.resource("m", "b"), mapping.literal("substr(c, 1, 1)")))
    assert set(mapping._plain_rules(rules)) == {rules[0]}
    got = [tuple(r) for r in mapping.to_triples(rules, lambda name: rows).collect()]
    assert sorted(got) == sorted({*(("n:1", p, f"m:{k}") for p in "pq" for k in (2, 3)), ("n:1", "r", '"x"'), ("m:2", "r", '"x"'), ("m:3", "r", '"x"')})


def test_steps_are_read_only_after_their_ends_were_split(spark, monkeypatch):
    """All brands are alike, so having one is all there is to know; orders are parted by their lines, so customers' orders are read once."""
    read = []
    monkeypatch.setattr(bisim, "alter", lambda t, scope, real=bisim.alter: (read.append(scope), real(t, scope))[1])
    triples = [(f"c{i}", "placed", f"o{j}") for i, j in ((1, 1), (1, 2), (2, 3), (3, 4))] + [("o1", "line", "p1"), ("o3", "line", "p2"), ("p1", "brand", "x"), ("p2", "brand", "y")]
    scope = LabelScope.of(("placed", "line", "brand"))
    found = bisim.refine(frame(spark, triples), scope)
    assert found.stable and blocks_of(found.table) == brute_blocks(triples, scope)
    assert read == [LabelScope.of(("placed",))]


@pytest.mark.parametrize("seed", range(3))
def test_edges_of_labels_with_ends_in_one_block(spark, seed):
    """Index edges and their number are those of joining all triples, whatever ends share a block and whatever blocks were given."""
    rng = random.Random(200 + seed)
    triples = random_graph(rng) + [("a:1", "r", "l:1"), ("a:2", "r", "l:2"), ("a:1", "t", "l:1")]
    t = frame(spark, triples)
    narrow = LabelScope.of(rng.sample("pqr", 1), rng.sample("pqr", rng.randrange(0, 2)))
    wide = LabelScope(narrow.forward | {"p"}, narrow.backward | {"q"})
    first = bisim.refine(t, narrow, max_rounds=rng.choice((1, None)))
    for b in (bisim.refine(t, LabelScope.none()), bisim.refine(t, narrow), bisim.refine(t, wide, seed=first), bisim.refine(t, wide, mode="frontier")):
        assert b.scope != wide or blocks_of(b.table) == brute_blocks(triples, wide)
        joined = index_graph.edges_of(index_graph.with_blocks(t, b.table))
        want = sorted(tuple(r) for r in joined.collect())
        assert sorted(tuple(r) for r in index_graph.edges_between(t, b).collect()) == want
        assert index_graph.size_between(t, b, len(triples)) == len(want) and (b.profiles is None or index_graph.size_between(t, b, 0) <= len(want))


def test_budget_measures_an_index_once(spark, monkeypatch):
    """Blocks that a wider scope doesn't split aren't joined to the triples again; those it splits are."""
    measured = []
    monkeypatch.setattr(index_graph, "size_between", lambda *args, real=index_graph.size_between: (measured.append(args[1].scope), real(*args))[1])
    workload = [parse_pattern(f"x <- {p}(x,y)") for p in "pqr"]
    triples = frame(spark, [(f"v{i}", p, f"w{i}") for i in range(8) for p in "pq"] + [("v1", "r", "w1")])
    assert advisor.advise_with_budget(workload, triples, 1.0) == LabelScope.of("pqr")
    assert measured == [LabelScope.of("p"), LabelScope.of("pqr")]
