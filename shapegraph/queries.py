"""The registered queries: one for each method, variant, baseline, measure, workload and operator."""

from __future__ import annotations

import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import oracles, streaming
from .functions import terms, udfs
from .operators import baselines, bisim, index_graph, relational, shape_match
from .plans import advisor, costs, prune
from .plans.engine import ShapeEngine
from .plans.query import PatternQuery, parse_pattern
from .plans.scope import COMMERCE_SCOPE, LabelScope
from .plans.workload import COMMERCE, CONTENT, QUERIES, as_table, graph_of
from .sources import mapping, tables
from .storage import fresh_path, kept, once

Query = Callable[[SparkSession, str], DataFrame]
LABELS = {g: frozenset(r.label for r in mapping.GRAPHS[g]) for g in mapping.GRAPHS}
CONTENT_SCOPE = advisor.advise(CONTENT)
#: name: (graph, scope, rounds that the oracle unrolls)
SCOPES: dict[str, tuple[str, LabelScope, int]] = {
    "scoped": ("CG", COMMERCE_SCOPE, 5),
    "backward": ("CG", LabelScope.backward_all(LABELS["CG"]), 5),
    "forward": ("KG", LabelScope.forward_all(LABELS["KG"]), 12),
    "two_way": ("KG", LabelScope.all(LABELS["KG"]), 12),
    "content": ("KG", CONTENT_SCOPE, 12),
    "none": ("CG", LabelScope.none(), 1),
    "backward_content": ("KG", LabelScope.backward_all(LABELS["KG"]), 12),
}
_COMPARED = ("C5", "C8", "C13", "K10", "K13")
_RATIOS = ("none", "backward", "scoped", "backward_content", "content", "forward")


def triples(spark: SparkSession, d: str, graph: str) -> DataFrame:
    return mapping.graph(spark, d, graph)


def index(spark: SparkSession, d: str, name: str) -> index_graph.ShapeIndex:
    """An index that is made once for a session, table folder and scope."""
    graph, scope, _ = SCOPES[name]
    return once(spark, ("index", d, name), lambda: index_graph.ShapeIndex.build(triples(spark, d, graph), scope))


def engine(spark: SparkSession, d: str, graph: str, scope: str | None = None) -> ShapeEngine:
    """The workload's engine of a graph, or that of a named scope; both graphs together serve the query that the structure rules out."""
    if graph == "CG+KG":
        return once(spark, ("engine", d, graph), lambda: ShapeEngine(index_graph.ShapeIndex.build(triples(spark, d, graph), LabelScope.forward_all(LABELS["CG"]))))
    name = scope or ("scoped" if graph == "CG" else "content")
    return once(spark, ("engine", d, name), lambda: ShapeEngine(index(spark, d, name)))


def baseline(spark: SparkSession, d: str, graph: str, kind: str):
    made = {"perprop": baselines.PerProperty, "triple": baselines.TripleTable, "wide": baselines.PropertyTables, "six": baselines.SixOrders}
    make = lambda: made[kind](triples(spark, d, graph)) if kind in made else baselines.MergeJoined(triples(spark, d, graph), f"merge_{graph.lower()}_{uuid.uuid4().hex[:12]}")
    return once(spark, ("baseline", d, graph, kind), make)


def _answer(name: str, scope: str | None = None, **options) -> Query:
    return lambda spark, d: engine(spark, d, graph_of(name), scope).run(QUERIES[name], **options)


def _backward(name: str) -> Query:
    return _answer(name, "backward" if graph_of(name) == "CG" else "backward_content")


def _perprop_layout(spark: SparkSession, d: str) -> DataFrame:
    e = ShapeEngine(index(spark, d, "scoped"), baseline(spark, d, "CG", "perprop"))
    return e.run(QUERIES["C13"], layout="per_property")


def _ask(name: str) -> Query:
    return lambda spark, d: spark.createDataFrame([(name, engine(spark, d, graph_of(name)).ask(QUERIES[name]))], "query_id string, answer boolean")


def _refined(name: str, **options) -> Query:
    graph, scope, _ = SCOPES[name]
    return lambda spark, d: bisim.refine(triples(spark, d, graph), scope, **options).table


def _indexes(spark: SparkSession, d: str, names: tuple[str, ...] = ("none", "backward", "scoped")) -> dict[str, index_graph.ShapeIndex]:
    return {n: index(spark, d, n) for n in names}


def _six_lookup(spark: SparkSession, d: str) -> DataFrame:
    return baseline(spark, d, "CG", "six").lookup(p="locatedIn", o="nation:7")


def _core_atoms(spark: SparkSession, d: str) -> DataFrame:
    rows = prune.rows(COMMERCE, COMMERCE_SCOPE) + prune.rows(CONTENT, CONTENT_SCOPE)
    return spark.createDataFrame(rows, "query_id string, atom_no long, atom string, pruned boolean")


def _budget_scope(spark: SparkSession, d: str) -> DataFrame:
    return advisor.scope_table(spark, advisor.advise_with_budget(COMMERCE, triples(spark, d, "CG"), 0.05))


def _encoded(spark: SparkSession, d: str) -> DataFrame:
    ids, names = terms.encode(triples(spark, d, "KG"))
    ids, names = kept(ids), kept(names)
    back = terms.decode(ids.where("p >= 0"), names, ["s", "o"])
    return back.groupBy("p").agg(F.count("*").alias("n_triples"), F.countDistinct("s").alias("n_subjects"))


def _saved(spark: SparkSession, d: str) -> DataFrame:
    path = fresh_path(spark, "index")
    index(spark, d, "scoped").save(path)
    return ShapeEngine(index_graph.ShapeIndex.load(spark, path)).run(QUERIES["C12"])


def _whole_blocks(spark: SparkSession, d: str) -> DataFrame:
    path = fresh_path(spark, "whole-blocks")
    index_graph.write_shape(index(spark, d, "scoped").layout, path, grouping="block")
    return index_graph.group_stats(spark.read.parquet(path)).groupBy("p").agg(F.count("*").alias("n_groups"), F.sum("n_rows").alias("n_rows"))


def _through(fmt: str) -> Query:
    def run(spark: SparkSession, d: str) -> DataFrame:
        nation, path = tables.table(spark, d, "nation"), fresh_path(spark, fmt)
        tables.write(nation, fmt, path)
        return tables.read_back(spark, fmt, path, nation.schema).select(*nation.columns)

    return run


def _ntriples(spark: SparkSession, d: str) -> DataFrame:
    path = fresh_path(spark, "ntriples")
    tables.write_ntriples(triples(spark, d, "KG"), path)
    return tables.read_ntriples(spark, path)


def _bucketed(spark: SparkSession, d: str) -> DataFrame:
    name = f"bucketed_{uuid.uuid4().hex[:12]}"
    tables.write_bucketed(triples(spark, d, "KG"), name, fresh_path(spark, "bucketed"), "s", 8)
    return spark.table(name).select("s", "p", "o")


def _ntriples_source(spark: SparkSession, d: str) -> DataFrame:
    path = fresh_path(spark, "ntriples")
    tables.write_ntriples(triples(spark, d, "KG"), path)
    udfs.register(spark)
    return spark.read.format("ntriples").load(path)


def _extent(spark: SparkSession, d: str) -> DataFrame:
    """Queries whose core is empty: answered by block members, no data joined."""
    found = []
    for name in ("C3", "C4", "C8"):
        e = ShapeEngine(_returned(spark, d)) if name == "C3" else engine(spark, d, "CG")
        plan = e.plan(QUERIES[name])
        if not prune.is_extension_only(plan.pruned):
            raise RuntimeError(f"{name} needs a data join")
        found.append(e.run(QUERIES[name]).select(F.lit(name).alias("query_id"), F.col(QUERIES[name].head[0]).alias("answer")))
    return found[0].unionAll(found[1]).unionAll(found[2])


def _returned(spark: SparkSession, d: str) -> index_graph.ShapeIndex:
    """An index that counts one label backward, which answers C3 alone."""
    return once(spark, ("index", d, "returned"), lambda: index_graph.ShapeIndex.build(triples(spark, d, "CG"), LabelScope.of((), ("hasReturned",))))


def _match_filter(spark: SparkSession, d: str) -> DataFrame:
    """A comparison on a literal's value, applied to the matches."""
    return engine(spark, d, "KG").run("v b <- purchase(v,b)").where(terms.literal_value(F.col("b"), "int") >= 3)


def _candidate_sets(spark: SparkSession, d: str) -> DataFrame:
    q, found = QUERIES["K12"], None
    for v, blocks in shape_match.candidates(q, index(spark, d, "content")).items():
        own = blocks.toDF("block").select(F.lit(v).alias("vertex"), "block")
        found = own if found is None else found.unionAll(own)
    return found


# -- streams


def _source(spark: SparkSession, d: str) -> str:
    return once(spark, ("events", d), lambda: streaming.source_dir(spark, tables.table(spark, d, "events")))


def _stream(spark: SparkSession, d: str, files: int | None = None) -> DataFrame:
    return streaming.events(spark, _source(spark, d), files)


def _plain(c: str) -> F.Column:
    return F.col(c).cast("timestamp_ntz")


def _tumbling(spark: SparkSession, d: str) -> DataFrame:
    out = streaming.drain(streaming.tumbling(_stream(spark, d)), "complete")
    last = out.agg(F.max("batch_no").alias("m")).first()["m"]
    return out.where(F.col("batch_no") == last).select(_plain("window.start").alias("day"), "event_type", "n_events", "total")


def _sliding(spark: SparkSession, d: str) -> DataFrame:
    out = streaming.drain(streaming.sliding(_stream(spark, d)), "complete")
    last = out.agg(F.max("batch_no").alias("m")).first()["m"]
    return out.where(F.col("batch_no") == last).select(_plain("window.start").alias("begins"), "n_events")


def _session(spark: SparkSession, d: str) -> DataFrame:
    out = streaming.drain(streaming.session(_stream(spark, d)), "complete")
    last = out.agg(F.max("batch_no").alias("m")).first()["m"]
    return out.where(F.col("batch_no") == last).select(_plain("session_window.start").alias("begins"), "user_id", "n_events")


def _stream_dedup(spark: SparkSession, d: str) -> DataFrame:
    found = streaming.drain(streaming.dedup(streaming.event_triples(_stream(spark, d)), "2 days"))
    return found.select("s", "p", "o")


def _stream_enrich(spark: SparkSession, d: str) -> DataFrame:
    return streaming.drain(streaming.enrich(_stream(spark, d), index(spark, d, "content").blocks)).select("event_id", "user_id", "block")


def _stream_join(spark: SparkSession, d: str) -> DataFrame:
    return streaming.drain(streaming.view_then_buy(_stream(spark, d), _stream(spark, d))).drop("batch_no")


def _stream_stateful(spark: SparkSession, d: str) -> DataFrame:
    out = streaming.drain(streaming.visit_shape(_stream(spark, d, 1)), "update")
    return out.groupBy("user_id").agg(F.max("n_events").alias("n_events"), F.max_by("kinds", "batch_no").alias("kinds"))


def _stream_late(spark: SparkSession, d: str) -> DataFrame:
    table = tables.table(spark, d, "events")
    path = once(spark, ("shuffled", d), lambda: streaming.shuffled_dir(spark, table))
    found = streaming.late_counts(streaming.events(spark, path, 1), table)
    return found.select(_plain("day").alias("day"), "event_type", "n_timely", "n_late")


def _stream_memory(spark: SparkSession, d: str) -> DataFrame:
    counts = _stream(spark, d).groupBy("event_type").agg(F.count("*").alias("n_events"))
    return streaming.to_memory(counts, f"counts_{uuid.uuid4().hex[:12]}")


def _late_part() -> F.Column:
    return (F.pmod(F.xxhash64("s"), F.lit(10)) == 0) & F.col("p").isin("purchase", "hasVisit")


def _maintained_index(spark: SparkSession, d: str) -> index_graph.ShapeIndex:
    """An index of most content triples that has followed a stream of the rest."""

    def make() -> index_graph.ShapeIndex:
        whole = triples(spark, d, "KG")
        before = index_graph.ShapeIndex.build(kept(whole.where(~_late_part())), CONTENT_SCOPE)
        return streaming.Maintained(before).follow(streaming.triples_from(spark, streaming.triple_files(whole.where(_late_part()))))

    return once(spark, ("maintained", d), make)


def _maintained(name: str) -> Query:
    """Answers over the maintained index are those of the whole graph."""
    return lambda spark, d: ShapeEngine(_maintained_index(spark, d)).run(QUERIES[name])


# -- the user-function surface


def _udf_term(spark: SparkSession, d: str) -> DataFrame:
    terms.register(spark)
    triples(spark, d, "KG").createOrReplaceTempView("content_triples")
    return spark.sql("select term_kind(o) as kind, count(*) as n from content_triples group by 1")


def _udf_arrow(spark: SparkSession, d: str) -> DataFrame:
    return triples(spark, d, "KG").groupBy(udfs.term_kind_arrow("o").alias("kind")).agg(F.count("*").alias("n"))


def _udaf(spark: SparkSession, d: str) -> DataFrame:
    counts = triples(spark, d, "KG").groupBy("p", "o").agg(F.count("*").alias("n"))
    return counts.groupBy("p").agg(F.round(udfs.edge_entropy("n"), 4).alias("entropy"))


def _udtf(spark: SparkSession, d: str) -> DataFrame:
    spark.udtf.register("parse_atoms", udfs.ParseAtoms)
    return spark.sql(f"select * from parse_atoms('{QUERIES['C13']}')")


def _udf_signature(spark: SparkSession, d: str) -> DataFrame:
    """Blocks after one round, told apart by a SQL function over each vertex's steps."""
    terms.register(spark)
    steps = bisim.alter(triples(spark, d, "KG"), CONTENT_SCOPE).select("v", F.struct("step", F.lit("0").alias("block")).alias("x"))
    steps.groupBy("v").agg(F.collect_list("x").alias("steps")).createOrReplaceTempView("vertex_steps")
    return spark.sql("select signature, count(*) as n_vertices from (select block_signature(steps) as signature from vertex_steps) group by 1")


def _udf_parts(spark: SparkSession, d: str) -> DataFrame:
    texts = spark.createDataFrame([(q.name, str(q)) for q in COMMERCE + CONTENT], "query_id string, text string")
    return texts.select("query_id", F.explode(udfs.canonical_parts("text")).alias("part"))


def queries() -> dict[str, Query]:
    found: dict[str, Query] = {
        "triples_commerce": lambda spark, d: triples(spark, d, "CG"),
        "triples_content": lambda spark, d: triples(spark, d, "KG"),
        "label_frequencies": lambda spark, d: costs.label_counts(triples(spark, d, "CG")),
        "altered_graph": lambda spark, d: bisim.alter(triples(spark, d, "CG"), COMMERCE_SCOPE),
        **{f"blocks_{n}": (lambda spark, d, n=n: index(spark, d, n).blocks) for n in SCOPES},
        "blocks_depth1": _refined("scoped", max_rounds=1),
        "blocks_depth2": _refined("scoped", max_rounds=2),
        "blocks_frontier": _refined("content", mode="frontier"),
        "blocks_seeded": lambda spark, d: bisim.refine(triples(spark, d, "CG"), COMMERCE_SCOPE, seed=index(spark, d, "scoped").blocks).table,
        "block_sizes": lambda spark, d: index(spark, d, "scoped").block_sizes(),
        "block_size_quantiles": lambda spark, d: costs.block_quantiles(index(spark, d, "scoped")),
        **{f"shape_edges_{n}": (lambda spark, d, n=n: index(spark, d, n).edges) for n in SCOPES},
        "unstable_vertices": lambda spark, d: costs.unstable_count(triples(spark, d, "CG"), index(spark, d, "scoped")),
        "layout_groups": lambda spark, d: index_graph.group_stats(index(spark, d, "scoped").layout),
        "layout_whole_blocks": _whole_blocks,
        "shape_matches_C13": lambda spark, d: shape_match.match(QUERIES["C13"], index(spark, d, "scoped")),
        "shape_matches_K12": lambda spark, d: shape_match.match(QUERIES["K12"], index(spark, d, "content")),
        "core_atoms": _core_atoms,
        "workload": lambda spark, d: as_table(spark, list(QUERIES.values())).select("query_id", "class", "atom_no", "s", "p", "o"),
        **{f"q_{n}": _answer(n) for n in QUERIES},
        "extension_only": _extent,
        **{f"back_{q.name}": _backward(q.name) for q in COMMERCE + CONTENT},
        **{f"per_match_{n}": _answer(n, strategy="per_match") for n in ("CT", "K15")},
        **{f"classes_{n}": _answer(n, strategy="classes") for n in ("CT", "C11", "K15")},
        "classes_drop_empty_K15": _answer("K15", strategy="classes", drop_empty=True),
        "match_filter": _match_filter,
        "candidate_sets_K12": _candidate_sets,
        "index_tables": lambda spark, d: index(spark, d, "scoped").describe(),
        "setwise_C13": _answer("C13", strategy="setwise"),
        "given_order_C13": _answer("C13", order="given"),
        "noprune_C13": _answer("C13", prune_trees=False),
        "perprop_layout_C13": _perprop_layout,
        **{f"ask_{n}": _ask(n) for n in ("C8", "C13", "K3", "K14")},
        **{f"base_{kind}_{n}": (lambda spark, d, kind=kind, n=n: baseline(spark, d, graph_of(n), kind).run(QUERIES[n])) for kind in ("triple", "wide", "six", "merge") for n in _COMPARED},
        **{f"base_perprop_{q.name}": (lambda spark, d, q=q: baseline(spark, d, graph_of(q.name), "perprop").run(q)) for q in COMMERCE + CONTENT},
        "base_given_order_C13": lambda spark, d: baseline(spark, d, "CG", "perprop").run(QUERIES["C13"], order="given"),
        "six_lookup": _six_lookup,
        "advised_scope": lambda spark, d: advisor.scope_table(spark, advisor.advise(COMMERCE)),
        "prunable_parts": lambda spark, d: advisor.prunable_parts_table(spark, COMMERCE + CONTENT),
        "budget_scope": _budget_scope,
        "scope_tradeoff": lambda spark, d: advisor.tradeoff(spark, _indexes(spark, d), COMMERCE),
        "cost_measures": lambda spark, d: costs.query_costs(spark, index(spark, d, "scoped"), COMMERCE),
        "rows_retrieved": lambda spark, d: costs.rows_retrieved(spark, index(spark, d, "scoped"), COMMERCE),
        "class_counts": lambda spark, d: costs.class_counts(spark, index(spark, d, "scoped"), COMMERCE),
        "work_by_strategy": lambda spark, d: costs.work_by_strategy(spark, index(spark, d, "scoped"), COMMERCE),
        "index_ratio": lambda spark, d: costs.index_ratio(spark, _indexes(spark, d, _RATIOS)),
        "term_dictionary": _encoded,
        "index_saved": _saved,
        **{name: (lambda spark, d, f=f: f(lambda t: tables.table(spark, d, t))) for name, (f, _) in relational.OPERATORS.items()},
        "agg_approx_distinct": lambda spark, d: tables.table(spark, d, "lineitem").groupBy("l_returnflag").agg(F.approx_count_distinct("l_partkey", 0.02).alias("parts")),
        "agg_approx_percentile": lambda spark, d: tables.table(spark, d, "lineitem").groupBy("l_returnflag").agg(F.percentile_approx("l_extendedprice", 0.5, 10_000).alias("middle")),
        "stream_tumbling": _tumbling,
        "stream_sliding": _sliding,
        "stream_session": _session,
        "stream_dedup": _stream_dedup,
        "stream_enrich": _stream_enrich,
        "stream_join": _stream_join,
        "stream_stateful": _stream_stateful,
        "stream_late": _stream_late,
        "stream_memory": _stream_memory,
        **{"stream_maintain" if n == "K6" else f"stream_maintain_{n}": _maintained(n) for n in ("K6", "K12", "K7")},
        "stream_maintain_edges": lambda spark, d: _maintained_index(spark, d).edges.groupBy("p").agg(F.sum("n_edges").alias("n_edges")),
        "udf_term": _udf_term,
        "udf_arrow": _udf_arrow,
        "udaf_pandas": _udaf,
        "udtf_parse": _udtf,
        "udf_signature": _udf_signature,
        "udf_canonical_part": _udf_parts,
        **{f"io_{fmt}": _through(fmt) for fmt in ("csv", "json", "orc", "parquet")},
        "io_ntriples": _ntriples,
        "io_ntriples_source": _ntriples_source,
        "io_bucketed": _bucketed,
        "index_vs_index": lambda spark, d: costs.index_vs_index(spark, _indexes(spark, d, ("scoped", "backward"))),
    }
    return found


def oracle_sql() -> dict[str, str]:
    over = lambda name, select: oracles.with_index(*SCOPES[name], select)
    edges = "select p, s_block, o_block, n_edges, n_s, n_o from edges"
    measures = "select '{n}' as scope, (select count(distinct block) from blocks) as n_blocks, count(*) as index_edges, cast(sum(n_edges) as bigint) as data_edges, (select max(k) from (select count(*) as k from edges group by p)) as edgemaxidx, max(n_edges) as edgemaxdata, cast({pruned} as bigint) as pruned_atoms from edges"
    ratio = "select '{n}' as name, count(*) as index_edges, cast(sum(n_edges) as bigint) as data_edges, round(count(*) / sum(n_edges), 6) as ratio from edges"
    three = ("none", "backward", "scoped")
    pruned = {"none": 0, "backward": 3, "scoped": sum(len(x) for n, x in oracles.PRUNED.items() if n.startswith("C"))}  # backward: C3, and ships and supplies of C9 and C12
    union = lambda text, names=three, **more: " union all ".join(f"select * from ({over(n, text.format(n=n, **{k: v[n] for k, v in more.items()}))}) as part_{n}" for n in names)
    asked = lambda n: f"select '{n}' as query_id, exists (select 1 from ({oracles.answers(graph_of(n), PatternQuery((), QUERIES[n].atoms))}) as a) as answer"
    day = "date_trunc('day', ts)"
    content = oracles.triples("KG")
    found = {
        "triples_commerce": oracles.triples("CG"),
        "triples_content": content,
        "label_frequencies": f"select p, count(*) as n_triples, count(distinct s) as n_subjects, count(distinct o) as n_objects from ({oracles.triples('CG')}) as t group by p",
        "altered_graph": oracles.altered("CG", COMMERCE_SCOPE),
        **{f"blocks_{n}": oracles.blocks(*SCOPES[n]) for n in SCOPES},
        "blocks_depth1": oracles.blocks("CG", COMMERCE_SCOPE, 1),
        "blocks_depth2": oracles.blocks("CG", COMMERCE_SCOPE, 2),
        "blocks_frontier": oracles.blocks(*SCOPES["content"]),
        "blocks_seeded": oracles.blocks(*SCOPES["scoped"]),
        "block_sizes": f"select block, count(*) as n_vertices from ({oracles.blocks(*SCOPES['scoped'])}) as b group by block",
        "block_size_quantiles": f"select count(*) as n_blocks, max(n) as largest, min(n) as smallest, quantile_cont(n, 0.5) as middle, quantile_cont(n, 0.9) as ninth, cast(sum(n) as bigint) as n_vertices from (select block, count(*) as n from ({oracles.blocks(*SCOPES['scoped'])}) as b group by block) as sizes",
        **{f"shape_edges_{n}": over(n, edges) for n in SCOPES},
        "unstable_vertices": "select cast(0 as bigint) as n_unstable",
        "layout_groups": over("scoped", "select p, s_block, count(*) as n_rows, count(distinct s) as n_subjects from blocked group by all"),
        "layout_whole_blocks": over("scoped", "select p, count(distinct s_block) as n_groups, count(*) as n_rows from blocked group by p"),
        "shape_matches_C13": over("scoped", oracles.matches(QUERIES["C13"])),
        "shape_matches_K12": over("content", oracles.matches(QUERIES["K12"])),
        "core_atoms": oracles.core_atoms(),
        "workload": oracles.workload(),
        **{f"q_{n}": oracles.answers(graph_of(n), q) for n, q in QUERIES.items()},
        "extension_only": " union all ".join(f"select '{n}' as query_id, {QUERIES[n].head[0]} as answer from ({oracles.answers('CG', QUERIES[n])}) as part_{n}" for n in ("C3", "C4", "C8")),
        **{f"back_{q.name}": oracles.answers(graph_of(q.name), q) for q in COMMERCE + CONTENT},
        **{f"{k}_{n}": oracles.answers(graph_of(n), QUERIES[n]) for k, names in (("per_match", ("CT", "K15")), ("classes", ("CT", "C11", "K15"))) for n in names},
        "classes_drop_empty_K15": oracles.answers("KG", QUERIES["K15"]),
        "match_filter": f"select v, b from ({oracles.answers('KG', parse_pattern('v b <- purchase(v,b)'))}) as m where try_cast(trim(b, '\"') as int) >= 3",
        "candidate_sets_K12": over("content", f"select distinct v as vertex, block from (unpivot (select {', '.join(f'b_{i} as {v}' for i, v in enumerate(QUERIES['K12'].vertices))} from ({oracles.matches(QUERIES['K12'])}) as m) on columns(*) into name v value block) as u"),
        "index_tables": over("scoped", "select 'blocks' as name, count(*) as n_rows from blocks union all select 'edges', count(*) from edges union all select 'layout', count(*) from blocked"),
        **{k: oracles.answers("CG", QUERIES["C13"]) for k in ("base_given_order_C13", "setwise_C13", "given_order_C13", "noprune_C13", "perprop_layout_C13")},
        **{f"ask_{n}": asked(n) for n in ("C8", "C13", "K3", "K14")},
        **{f"base_{kind}_{n}": oracles.answers(graph_of(n), QUERIES[n]) for kind in ("triple", "wide", "six", "merge") for n in _COMPARED},
        **{f"base_perprop_{q.name}": oracles.answers(graph_of(q.name), q) for q in COMMERCE + CONTENT},
        "six_lookup": f"select s, p, o from ({oracles.triples('CG')}) as t where p = 'locatedIn' and o = 'nation:7'",
        "advised_scope": oracles.values([("forward", p) for p in oracles.ADVISED_FORWARD] + [("backward", p) for p in oracles.ADVISED_BACKWARD], "direction, label"),
        "budget_scope": oracles.values([("forward", p) for p in oracles.ADVISED_FORWARD] + [("backward", p) for p in oracles.ADVISED_BACKWARD if p != "hasReturned"], "direction, label"),
        "prunable_parts": oracles.values(list(oracles.PARTS), "part, n_queries").replace("select *", "select part, cast(n_queries as bigint) as n_queries"),
        "cost_measures": over("scoped", oracles.cost_measures()),
        "rows_retrieved": over("scoped", oracles.rows_retrieved()),
        "class_counts": over("scoped", oracles.class_counts()),
        "work_by_strategy": over("scoped", oracles.work_by_strategy()),
        "index_vs_index": f"select a.ratio / b.ratio as ratio from ({over('scoped', ratio.format(n='scoped'))}) as a, ({over('backward', ratio.format(n='backward'))}) as b",
        "scope_tradeoff": union(measures, pruned=pruned),
        "index_ratio": union(ratio, _RATIOS),
        "term_dictionary": f"select p, count(*) as n_triples, count(distinct s) as n_subjects from (select dense_rank() over (order by p) - 1 as p, s from ({content}) as t) as numbered group by p".replace("dense_rank() over (order by p) - 1 as p", "cast(dense_rank() over (order by p) - 1 as integer) as p"),
        "index_saved": oracles.answers("CG", QUERIES["C12"]),
        **{name: sql for name, (_, sql) in relational.OPERATORS.items()},
        "stream_tumbling": f"select cast({day} as timestamp) as day, event_type, count(*) as n_events, round(sum(value), 2) as total from events group by 1, 2",
        "stream_sliding": "select cast(d as timestamp) as begins, count(*) as n_events from (select unnest([date_trunc('day', ts), date_trunc('day', ts) - interval 1 day]) as d from events) as w group by 1",
        "stream_session": "select min(ts) as begins, user_id, count(*) as n_events from (select *, sum(fresh) over (partition by user_id order by ts, event_id) as g from (select *, case when lag(ts) over (partition by user_id order by ts, event_id) > ts - interval 2 day then 0 else 1 end as fresh from events) as a) as b group by user_id, g",
        "stream_dedup": f"select s, p, o from ({content}) as t where p in ('hasVisit', 'click', 'view', 'purchase', 'signup', 'error')",
        "stream_join": relational.OPERATORS["join_interval"][1].replace("select a.event_id as view_id, b.event_id as purchase_id", "select a.event_id as view_id, b.event_id as purchase_id, a.user_id as user_id"),
        "stream_stateful": "select user_id, count(*) as n_events, string_agg(distinct event_type, ',' order by event_type) as kinds from events group by 1",
        # parts 2, 3, 0, 1 arrive one by one; a day is closed once the watermark, a day behind the latest event, has passed it. Spark
        # drops by the watermark that held when the batch before began, so two batches back count
        "stream_late": """with parts as (select *, cast(floor(event_id * 4 / ((select max(event_id) from events) + 1)) as int) as part from events),
            seen as (select part, max(ts) as latest, case part when 2 then 0 when 3 then 1 when 0 then 2 else 3 end as turn from parts group by part),
            marks as (select turn, part, max(latest) over (order by turn rows between unbounded preceding and 2 preceding) - interval 1 day as closed from seen),
            judged as (select date_trunc('day', ts) as day, event_type, closed is null or date_trunc('day', ts) + interval 1 day > closed as timely from parts join marks using (part))
            select cast(day as timestamp) as day, event_type, count(*) filter (where timely) as n_timely, count(*) filter (where not timely) as n_late from judged group by 1, 2""",
        "stream_memory": "select event_type, count(*) as n_events from events group by 1",
        **{f"stream_maintain_{n}": oracles.answers("KG", QUERIES[n]) for n in ("K12", "K7")},
        "stream_maintain_edges": f"select p, count(*) as n_edges from ({content}) as t group by p",
        "stream_enrich": f"select e.event_id, e.user_id, b.block from events e left join ({oracles.blocks(*SCOPES['content'])}) as b on b.v = concat('user:', cast(e.user_id as varchar))",
        "stream_maintain": oracles.answers("KG", QUERIES["K6"]),
        "udf_term": f"select case when starts_with(o, '\"') then 'lit' else split_part(o, ':', 1) end as kind, count(*) as n from ({content}) as t group by 1",
        "udaf_pandas": f"select p, round(-sum(n / total * log2(n / total)), 4) as entropy from (select p, n, sum(n) over (partition by p) as total from (select p, o, count(*) as n from ({content}) as t group by all) as c) as shares group by p",
        **{f"io_{fmt}": "select n_nationkey, n_name, n_regionkey from nation" for fmt in ("csv", "json", "orc", "parquet")},
        "io_ntriples": content,
        "io_ntriples_source": content,
        "io_bucketed": content,
        "udtf_parse": oracles.values([(i, *atom, bool({"x", "s"} & set(atom[1:]))) for i, atom in enumerate(oracles.atoms_of("C13"))], "atom_no, p, s, o, in_head"),
        "udf_signature": f"select signature, count(*) as n_vertices from (select md5(string_agg(distinct step || '>0', ',' order by step || '>0')) as signature from ({oracles.altered('KG', CONTENT_SCOPE)}) as steps group by v) as g group by 1",
        "udf_canonical_part": oracles.values([(n, part) for part, names in oracles.PARTS_OF.items() for n in names], "query_id, part"),
    }
    found["udf_arrow"] = found["udf_term"]
    return found
