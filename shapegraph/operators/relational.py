"""Ordinary relational operators over the given tables, each with its SQL twin for the oracle.

``OPERATORS`` maps a name to (function of a table getter, SQL). They use built-in functions only, so scans are
pruned to the columns used and joins are left to the optimizer except where a strategy is what is shown.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..storage import kept

Tables = Callable[[str], DataFrame]
OPERATORS: dict[str, tuple[Callable[[Tables], DataFrame], str]] = {}


def _op(name: str, sql: str):
    def add(f: Callable[[Tables], DataFrame]) -> Callable[[Tables], DataFrame]:
        OPERATORS[name] = (f, sql)
        return f

    return add


def _money(c: Column) -> Column:
    return F.round(c, 2)


# -- projections and filters


@_op("filter_literal", "select p_partkey, p_size from part where p_size between 10 and 20 and p_brand in ('Brand#1', 'Brand#2')")
def filter_literal(t: Tables) -> DataFrame:
    return t("part").where(F.col("p_size").between(10, 20) & F.col("p_brand").isin("Brand#1", "Brand#2")).select("p_partkey", "p_size")


@_op("project_expr", "select l_orderkey, l_linenumber, l_partkey, cast(floor(l_extendedprice * 100 + 0.5) as bigint) as cents, round(l_discount + l_tax, 2) as off from lineitem")
def project_expr(t: Tables) -> DataFrame:
    return t("lineitem").select("l_orderkey", "l_linenumber", "l_partkey", F.floor(F.col("l_extendedprice") * 100 + 0.5).alias("cents"), _money(F.col("l_discount") + F.col("l_tax")).alias("off"))


@_op("like_rlike", "select p_partkey, p_name from part where p_name like '%ring%' and regexp_matches(p_type, '^[A-P]') and not starts_with(p_name, 'small')")
def like_rlike(t: Tables) -> DataFrame:
    return t("part").where(F.col("p_name").like("%ring%") & F.col("p_type").rlike("^[A-P]") & ~F.col("p_name").startswith("small")).select("p_partkey", "p_name")


@_op("case_when", "select o_orderkey, case when o_totalprice > 200000 then 'large' when o_totalprice > 100000 then 'middle' else 'small' end as size_class from orders")
def case_when(t: Tables) -> DataFrame:
    price = F.col("o_totalprice")
    return t("orders").select("o_orderkey", F.when(price > 200000, "large").when(price > 100000, "middle").otherwise("small").alias("size_class"))


@_op("null_safe_eq", "select d.doc_id from documents d left join labels l using (doc_id) where l.toxic is not distinct from null or l.quality is not distinct from 1")
def null_safe_eq(t: Tables) -> DataFrame:
    joined = t("documents").select("doc_id").join(t("labels"), "doc_id", "left")
    return joined.where(F.col("toxic").eqNullSafe(None) | F.col("quality").eqNullSafe(1)).select("doc_id")


# -- joins

_ORDER_LINES = "select o_orderkey, count(*) as n_lines from orders join lineitem on o_orderkey = l_orderkey where o_orderstatus = 'F' group by o_orderkey"


def _order_lines(t: Tables, hint: str | None) -> DataFrame:
    orders = t("orders").where("o_orderstatus = 'F'").select("o_orderkey")
    lines = t("lineitem").select(F.col("l_orderkey").alias("o_orderkey"))
    return lines.join(orders.hint(hint) if hint else orders, "o_orderkey").groupBy("o_orderkey").agg(F.count("*").alias("n_lines"))


for _name, _hint in (("auto", None), ("hash", "shuffle_hash"), ("merge", "merge")):
    _op(f"join_inner_{_name}", _ORDER_LINES)(lambda t, h=_hint: _order_lines(t, h))


@_op("join_inner_broadcast", "select c_custkey, n_name, r_name from customer join nation on c_nationkey = n_nationkey join region on n_regionkey = r_regionkey")
def join_inner_broadcast(t: Tables) -> DataFrame:
    # nation and region are of fixed size, 25 and 5 rows
    small = t("nation").join(F.broadcast(t("region")), F.col("n_regionkey") == F.col("r_regionkey"))
    return t("customer").join(F.broadcast(small), F.col("c_nationkey") == F.col("n_nationkey")).select("c_custkey", "n_name", "r_name")


@_op("join_left", "select d.doc_id, l.quality from documents d left join labels l on d.doc_id = l.doc_id")
def join_left(t: Tables) -> DataFrame:
    return t("documents").select("doc_id").join(t("labels").select("doc_id", "quality"), "doc_id", "left")


@_op("join_right", "select d.doc_id as labelled, l.toxic from documents d right join labels l on d.doc_id = l.doc_id and d.lang = 'en'")
def join_right(t: Tables) -> DataFrame:
    d, lab = t("documents").where("lang = 'en'").select(F.col("doc_id").alias("labelled")), t("labels")
    return d.join(lab, F.col("labelled") == F.col("doc_id"), "right").select("labelled", "toxic")


@_op("join_full", "select l.doc_id, l.quality, p.page_id, p.url from labels l full join pages p on l.doc_id = p.page_id")
def join_full(t: Tables) -> DataFrame:
    """Both tables whole; their ids leave unmatched rows on both sides at every size."""
    return t("labels").select("doc_id", "quality").join(t("pages").select("page_id", "url"), F.col("doc_id") == F.col("page_id"), "full")


def bloom_join(large: DataFrame, small: DataFrame, key: str, bits: int = 22) -> DataFrame:
    """An inner join whose larger side loses most rows without a partner before it is shuffled.

    The smaller side's keys set bits of two tables of ``2 ** bits``, kept as (word, bits) rows, at most 2 ** (bits - 6) each
    whatever the size, which are broadcast.
    """
    for seed in (1, 2):
        cell = lambda: F.pmod(F.xxhash64(F.lit(seed), F.col(key)), F.lit(1 << bits))  # noqa: B023, E731
        bit = F.expr("shiftleft(1L, cast(_cell & 63 as int))")
        words = small.select(cell().alias("_cell")).select(F.shiftright("_cell", 6).alias("_word"), bit.alias("_bit")).groupBy("_word").agg(F.bit_or("_bit").alias("_bits"))
        large = large.withColumn("_cell", cell()).withColumn("_word", F.shiftright("_cell", 6)).join(F.broadcast(words), "_word")
        large = large.where(F.col("_bits").bitwiseAND(bit) != 0).drop("_word", "_cell", "_bits")
    return large.join(small, key)


@_op("join_bloom", "select o_orderkey, count(*) as n_lines from orders join lineitem on o_orderkey = l_orderkey where o_orderstatus = 'P' and o_orderpriority = '1-URGENT' group by o_orderkey")
def join_bloom(t: Tables) -> DataFrame:
    orders = t("orders").where("o_orderstatus = 'P' and o_orderpriority = '1-URGENT'").select("o_orderkey")
    return bloom_join(t("lineitem").select(F.col("l_orderkey").alias("o_orderkey")), orders, "o_orderkey").groupBy("o_orderkey").agg(F.count("*").alias("n_lines"))


@_op("join_semi", "select c_custkey from customer where exists (select 1 from orders where o_custkey = c_custkey and o_orderpriority = '1-URGENT')")
def join_semi(t: Tables) -> DataFrame:
    return t("customer").select("c_custkey").join(t("orders").where("o_orderpriority = '1-URGENT'"), F.col("c_custkey") == F.col("o_custkey"), "left_semi")


@_op("join_anti", "select o_orderkey from orders where not exists (select 1 from lineitem where l_orderkey = o_orderkey)")
def join_anti(t: Tables) -> DataFrame:
    return t("orders").select("o_orderkey").join(t("lineitem").select("l_orderkey"), F.col("o_orderkey") == F.col("l_orderkey"), "left_anti")


@_op("join_cross", "select r_name, n_name from region cross join nation")
def join_cross(t: Tables) -> DataFrame:
    return t("region").select("r_name").crossJoin(t("nation").select("n_name"))  # 5 by 25 rows


@_op("join_theta", "select a.n_nationkey as low, b.n_nationkey as high from nation a join nation b on a.n_regionkey < b.n_regionkey and a.n_nationkey < b.n_nationkey")
def join_theta(t: Tables) -> DataFrame:
    a = t("nation").select(F.col("n_nationkey").alias("low"), F.col("n_regionkey").alias("low_region"))
    b = t("nation").select(F.col("n_nationkey").alias("high"), F.col("n_regionkey").alias("high_region"))
    return a.join(b, (F.col("low_region") < F.col("high_region")) & (F.col("low") < F.col("high"))).select("low", "high")


@_op("join_range", "select b.band, count(*) as n_parts from part join (select distinct p_size as band, p_size * 20.0 + 900 as low, p_size * 20.0 + 960 as high from part) b on p_retailprice >= low and p_retailprice < high group by b.band")
def join_range(t: Tables) -> DataFrame:
    """Ranges meet values by an equi join on buckets of the key's width; each range reaches few buckets."""
    width = 60
    bands = t("part").select(F.col("p_size").alias("band")).distinct().select("band", (F.col("band") * 20.0 + 900).alias("low"), (F.col("band") * 20.0 + 960).alias("high"))
    bands = bands.withColumn("bucket", F.explode(F.sequence(F.floor(F.col("low") / width), F.floor(F.col("high") / width))))
    values = t("part").select("p_retailprice", F.floor(F.col("p_retailprice") / width).alias("bucket"))
    return values.join(bands, "bucket").where("p_retailprice >= low and p_retailprice < high").groupBy("band").agg(F.count("*").alias("n_parts"))


@_op("join_interval", "select a.event_id as view_id, b.event_id as purchase_id from events a join events b on a.user_id = b.user_id and a.event_type = 'view' and b.event_type = 'purchase' and b.ts >= a.ts and b.ts <= a.ts + interval 1 day")
def join_interval(t: Tables) -> DataFrame:
    e = t("events")
    a = e.where("event_type = 'view'").select(F.col("event_id").alias("view_id"), "user_id", F.col("ts").alias("seen"))
    b = e.where("event_type = 'purchase'").select(F.col("event_id").alias("purchase_id"), "user_id", F.col("ts").alias("bought"))
    return a.join(b, "user_id").where("bought >= seen and bought <= seen + interval 1 day").select("view_id", "purchase_id")


@_op("join_asof", "select p.event_id as purchase_id, (select max(v.ts) from events v where v.user_id = p.user_id and v.event_type = 'view' and v.ts <= p.ts) as last_view from events p where p.event_type = 'purchase'")
def join_asof(t: Tables) -> DataFrame:
    """Last view at or before each purchase: one sorted window over both, no join of pairs."""
    e = t("events").where("event_type in ('view', 'purchase')").select("event_id", "user_id", "event_type", "ts")
    w = Window.partitionBy("user_id").orderBy("ts").rangeBetween(Window.unboundedPreceding, Window.currentRow)
    seen = e.withColumn("last_view", F.max(F.when(F.col("event_type") == "view", F.col("ts"))).over(w))
    return seen.where("event_type = 'purchase'").select(F.col("event_id").alias("purchase_id"), "last_view")


@_op("join_self_triangle", "select count(*) as n_triangles from (select distinct l_suppkey as s, l_orderkey as o from lineitem) a join (select distinct l_suppkey as s, l_partkey as p from lineitem) b using (s) join (select distinct l_orderkey as o, l_partkey as p from lineitem where l_returnflag = 'R') c on a.o = c.o and b.p = c.p")
def join_self_triangle(t: Tables) -> DataFrame:
    line = t("lineitem")
    ships = line.select(F.col("l_suppkey").alias("s"), F.col("l_orderkey").alias("o")).distinct()
    supplies = line.select(F.col("l_suppkey").alias("s"), F.col("l_partkey").alias("p")).distinct()
    returned = line.where("l_returnflag = 'R'").select(F.col("l_orderkey").alias("o"), F.col("l_partkey").alias("p")).distinct()
    return ships.join(returned, "o").join(supplies, ["s", "p"]).agg(F.count("*").alias("n_triangles"))


# -- aggregations


@_op("agg_hash", "select l_returnflag, l_linestatus, count(*) as n, round(sum(l_quantity), 2) as quantity, round(avg(l_discount), 6) as discount, min(l_shipdate) as first_ship, max(l_shipdate) as last_ship from lineitem group by all")
def agg_hash(t: Tables) -> DataFrame:
    return t("lineitem").groupBy("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"), _money(F.sum("l_quantity")).alias("quantity"), F.round(F.avg("l_discount"), 6).alias("discount"), F.min("l_shipdate").alias("first_ship"), F.max("l_shipdate").alias("last_ship"))


@_op("agg_distinct", "select l_returnflag, count(distinct l_orderkey) as orders, count(distinct l_partkey) as parts from lineitem group by 1")
def agg_distinct(t: Tables) -> DataFrame:
    return t("lineitem").groupBy("l_returnflag").agg(F.countDistinct("l_orderkey").alias("orders"), F.countDistinct("l_partkey").alias("parts"))


@_op("agg_having", "select o_custkey, count(*) as n from orders group by 1 having count(*) >= 15")
def agg_having(t: Tables) -> DataFrame:
    return t("orders").groupBy("o_custkey").agg(F.count("*").alias("n")).where("n >= 15")


@_op("agg_filter_clause", "select user_id, count(*) filter (where event_type = 'view') as views, count(*) filter (where event_type = 'error') as errors, bool_or(event_type = 'signup') as signed_up, bool_and(value > 1) as all_above from events group by 1")
def agg_filter_clause(t: Tables) -> DataFrame:
    kind = F.col("event_type")
    return t("events").groupBy("user_id").agg(F.count_if(kind == "view").alias("views"), F.count_if(kind == "error").alias("errors"), F.bool_or(kind == "signup").alias("signed_up"), F.bool_and(F.col("value") > 1).alias("all_above"))


@_op("agg_grouping_sets", "select o_orderstatus, o_orderpriority, count(*) as n from orders group by grouping sets ((o_orderstatus), (o_orderpriority), ())")
def agg_grouping_sets(t: Tables) -> DataFrame:
    status, priority = F.col("o_orderstatus"), F.col("o_orderpriority")
    return t("orders").groupingSets([[status], [priority], []], status, priority).agg(F.count("*").alias("n"))


@_op("agg_cube", "select l_returnflag, l_linestatus, count(*) as n from lineitem group by cube (l_returnflag, l_linestatus)")
def agg_cube(t: Tables) -> DataFrame:
    return t("lineitem").cube("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"))


@_op("agg_rollup", "select lang, source, count(*) as n from documents group by rollup (lang, source)")
def agg_rollup(t: Tables) -> DataFrame:
    return t("documents").rollup("lang", "source").agg(F.count("*").alias("n"))


@_op("agg_pivot", "select o_orderpriority, count(*) filter (where o_orderstatus = 'F') as finished, count(*) filter (where o_orderstatus = 'O') as open from orders group by 1")
def agg_pivot(t: Tables) -> DataFrame:
    wide = t("orders").groupBy("o_orderpriority").pivot("o_orderstatus", ["F", "O"]).count()
    return wide.select("o_orderpriority", F.coalesce("F", F.lit(0)).alias("finished"), F.coalesce("O", F.lit(0)).alias("open"))


@_op("agg_max_by", "select o_custkey, arg_max(o_orderkey, (o_totalprice, o_orderkey)) as dearest, arg_min(o_orderkey, (o_totalprice, o_orderkey)) as cheapest from orders group by 1")
def agg_max_by(t: Tables) -> DataFrame:
    key = F.struct("o_totalprice", "o_orderkey")
    return t("orders").groupBy("o_custkey").agg(F.max_by("o_orderkey", key).alias("dearest"), F.min_by("o_orderkey", key).alias("cheapest"))


@_op("agg_stats", "select l_returnflag, round(stddev_samp(l_quantity), 4) as spread, round(corr(l_quantity, l_extendedprice), 4) as together, round(quantile_cont(l_quantity, 0.5), 4) as middle from lineitem group by 1")
def agg_stats(t: Tables) -> DataFrame:
    return t("lineitem").groupBy("l_returnflag").agg(F.round(F.stddev_samp("l_quantity"), 4).alias("spread"), F.round(F.corr("l_quantity", "l_extendedprice"), 4).alias("together"), F.round(F.percentile("l_quantity", 0.5), 4).alias("middle"))


@_op("agg_collect_sorted", "select conv_id, string_agg(role, ',' order by turn) as roles from conversations group by 1")
def agg_collect_sorted(t: Tables) -> DataFrame:
    turns = F.array_sort(F.collect_list(F.struct("turn", "role")))
    return t("conversations").groupBy("conv_id").agg(F.array_join(F.transform(turns, lambda x: x["role"]), ",").alias("roles"))


@_op("agg_listagg", "select n_regionkey, string_agg(n_name, '|' order by n_name) as nations from nation group by 1")
def agg_listagg(t: Tables) -> DataFrame:
    return t("nation").groupBy("n_regionkey").agg(F.expr("listagg(n_name, '|') within group (order by n_name)").alias("nations"))


@_op("agg_mode", "select user_id, min(event_type) as commonest from (select user_id, event_type, rank() over (partition by user_id order by n desc) as r from (select user_id, event_type, count(*) as n from events group by 1, 2) as c) as ranked where r = 1 group by 1")
def agg_mode(t: Tables) -> DataFrame:
    """The smallest of several commonest values."""
    return t("events").groupBy("user_id").agg(F.mode("event_type", True).alias("commonest"))


# -- windows


@_op("win_rank_family", "select o_orderkey, row_number() over w as number, rank() over v as place, dense_rank() over v as dense from orders window w as (partition by o_custkey order by o_orderdate, o_orderkey), v as (partition by o_custkey order by o_orderpriority)")
def win_rank_family(t: Tables) -> DataFrame:
    w, v = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey"), Window.partitionBy("o_custkey").orderBy("o_orderpriority")
    return t("orders").select("o_orderkey", F.row_number().over(w).cast("long").alias("number"), F.rank().over(v).cast("long").alias("place"), F.dense_rank().over(v).cast("long").alias("dense"))


@_op("win_lag_lead", "select conv_id, turn, lag(role) over w as before, lead(role) over w as after from conversations window w as (partition by conv_id order by turn)")
def win_lag_lead(t: Tables) -> DataFrame:
    w = Window.partitionBy("conv_id").orderBy("turn")
    return t("conversations").select("conv_id", "turn", F.lag("role").over(w).alias("before"), F.lead("role").over(w).alias("after"))


@_op("win_running_sum", "select event_id, count(*) over w as so_far, cast(sum(floor(value)) over w as bigint) as running from events window w as (partition by user_id order by ts, event_id rows unbounded preceding)")
def win_running_sum(t: Tables) -> DataFrame:
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    return t("events").select("event_id", F.count("*").over(w).alias("so_far"), F.sum(F.floor("value")).over(w).alias("running"))


@_op("win_range_frame", "select event_id, count(*) over (partition by user_id order by epoch(ts)::bigint range between 86400 preceding and current row) as day_events from events")
def win_range_frame(t: Tables) -> DataFrame:
    """Seconds are rounded, halves to the even one, as the SQL's cast does; ``unix_timestamp`` would cut them off."""
    seconds = F.rint(F.unix_micros(F.col("ts").cast("timestamp")) / 1e6).cast("long")
    w = Window.partitionBy("user_id").orderBy("seconds").rangeBetween(-86400, Window.currentRow)
    return t("events").withColumn("seconds", seconds).select("event_id", F.count("*").over(w).alias("day_events"))


@_op("win_first_last_nth", "select o_orderkey, first_value(o_orderkey) over w as first_order, last_value(o_orderkey) over w as last_order, nth_value(o_orderkey, 2) over w as second_order from orders window w as (partition by o_custkey order by o_orderdate, o_orderkey rows between unbounded preceding and unbounded following)")
def win_first_last_nth(t: Tables) -> DataFrame:
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    return t("orders").select("o_orderkey", F.first("o_orderkey").over(w).alias("first_order"), F.last("o_orderkey").over(w).alias("last_order"), F.nth_value("o_orderkey", 2).over(w).alias("second_order"))


@_op("win_ntile_percent", "select p_partkey, ntile(4) over w as quarter, round(percent_rank() over w, 6) as share, round(cume_dist() over w, 6) as upto from part window w as (partition by p_brand order by p_retailprice, p_partkey)")
def win_ntile_percent(t: Tables) -> DataFrame:
    w = Window.partitionBy("p_brand").orderBy("p_retailprice", "p_partkey")
    return t("part").select("p_partkey", F.ntile(4).over(w).cast("long").alias("quarter"), F.round(F.percent_rank().over(w), 6).alias("share"), F.round(F.cume_dist().over(w), 6).alias("upto"))


@_op("win_topk_per_group", "select source, doc_id from (select source, doc_id, row_number() over (partition by source order by n_chars desc, doc_id) as r from documents) where r <= 3")
def win_topk_per_group(t: Tables) -> DataFrame:
    w = Window.partitionBy("source").orderBy(F.desc("n_chars"), "doc_id")
    return t("documents").select("source", "doc_id", F.row_number().over(w).alias("r")).where("r <= 3").select("source", "doc_id")


# -- sorts and sets


@_op("sort_global_limit", "select o_orderkey from orders order by o_totalprice desc, o_orderkey limit 50")
def sort_global_limit(t: Tables) -> DataFrame:
    return t("orders").orderBy(F.desc("o_totalprice"), "o_orderkey").limit(50).select("o_orderkey")


@_op("topk", "select p_partkey, p_retailprice from part order by p_retailprice desc, p_partkey limit 10")
def topk(t: Tables) -> DataFrame:
    return t("part").orderBy(F.desc("p_retailprice"), "p_partkey").limit(10).select("p_partkey", "p_retailprice")


def _keys(t: Tables) -> tuple[DataFrame, DataFrame]:
    return t("customer").select(F.col("c_nationkey").alias("k")), t("supplier").select(F.col("s_nationkey").alias("k"))


for _name, _sql, _f in (
    ("union_all", "union all", lambda a, b: a.unionAll(b)),
    ("union_distinct", "union", lambda a, b: a.union(b).distinct()),
    ("intersect", "intersect", lambda a, b: a.intersect(b)),
    ("intersect_all", "intersect all", lambda a, b: a.intersectAll(b)),
    ("except_all", "except all", lambda a, b: a.exceptAll(b)),
):
    _op(_name, f"select c_nationkey as k from customer {_sql} select s_nationkey as k from supplier")(lambda t, f=_f: f(*_keys(t)))


@_op("except", "select o_orderkey as k from orders except select l_orderkey as k from lineitem")
def except_(t: Tables) -> DataFrame:
    return t("orders").select(F.col("o_orderkey").alias("k")).subtract(t("lineitem").select(F.col("l_orderkey").alias("k")))


@_op("distinct", "select distinct p_brand, p_type from part")
def distinct(t: Tables) -> DataFrame:
    return t("part").select("p_brand", "p_type").distinct()


# -- scalar functions


@_op("fn_string", "select p_partkey, upper(p_name) as up, concat_ws('-', p_brand, p_type) as joined, lpad(cast(p_size as varchar), 4, '0') as padded, translate(p_brand, '#', '/') as moved, md5(p_name) as digest, levenshtein(p_brand, p_type) as apart, trim(concat(' ', p_name, ' ')) as trimmed from part")
def fn_string(t: Tables) -> DataFrame:
    return t("part").select("p_partkey", F.upper("p_name").alias("up"), F.concat_ws("-", "p_brand", "p_type").alias("joined"), F.lpad(F.col("p_size").cast("string"), 4, "0").alias("padded"), F.translate("p_brand", "#", "/").alias("moved"), F.md5("p_name").alias("digest"), F.levenshtein("p_brand", "p_type").cast("long").alias("apart"), F.trim(F.concat(F.lit(" "), "p_name", F.lit(" "))).alias("trimmed"))


@_op("fn_regex_links", """select page_id, unnest(regexp_extract_all(html, 'href="([^"]*)"', 1)) as target from pages""")
def fn_regex_links(t: Tables) -> DataFrame:
    return t("pages").select("page_id", F.explode(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), F.lit(1))).alias("target"))


@_op("fn_date", "select o_orderkey, cast(year(o_orderdate) as integer) as y, cast(quarter(o_orderdate) as integer) as q, cast(date_trunc('month', o_orderdate) as timestamp) as month_start, cast(date_diff('day', date '1992-01-01', cast(o_orderdate as date)) as integer) as days from orders")
def fn_date(t: Tables) -> DataFrame:
    d = F.col("o_orderdate")
    return t("orders").select("o_orderkey", F.year(d).alias("y"), F.quarter(d).alias("q"), F.date_trunc("month", d).cast("timestamp_ntz").alias("month_start"), F.datediff(d.cast("date"), F.lit("1992-01-01").cast("date")).alias("days"))


@_op("fn_math", "select event_id, cast(floor(value) as bigint) as low, cast(ceil(value) as bigint) as high, round(sqrt(value), 6) as root, cast(event_id % 7 as bigint) as rest, greatest(value, 50.0) as at_least from events")
def fn_math(t: Tables) -> DataFrame:
    v = F.col("value")
    return t("events").select("event_id", F.floor(v).alias("low"), F.ceil(v).alias("high"), F.round(F.sqrt(v), 6).alias("root"), F.pmod(F.col("event_id"), F.lit(7)).cast("long").alias("rest"), F.greatest(v, F.lit(50.0)).alias("at_least"))


@_op("fn_array", "select doc_id, cast(len(w) as bigint) as n_words, cast(len(list_distinct(w)) as bigint) as n_distinct, w[1] as first_word from (select doc_id, regexp_split_to_array(text, ' ') as w from documents)")
def fn_array(t: Tables) -> DataFrame:
    w = F.split("text", " ", -1)
    return t("documents").select("doc_id", w.alias("w")).select("doc_id", F.size("w").cast("long").alias("n_words"), F.size(F.array_distinct("w")).cast("long").alias("n_distinct"), F.get("w", F.lit(0)).alias("first_word"))


@_op("fn_higher_order", "select vec_id, cast(len(list_filter(embedding, lambda x: x > 0)) as bigint) as positive, round(cast(list_aggregate(embedding, 'max') as double), 4) as top from embeddings")
def fn_higher_order(t: Tables) -> DataFrame:
    e = F.col("embedding")
    return t("embeddings").select("vec_id", F.size(F.filter(e, lambda x: x > 0)).cast("long").alias("positive"), F.round(F.array_max(e).cast("double"), 4).alias("top"))


@_op("fn_map", "select conv_id, cast(count(*) filter (where role = 'user') as bigint) as user_turns, cast(count(distinct role) as bigint) as n_roles from conversations group by 1")
def fn_map(t: Tables) -> DataFrame:
    per = t("conversations").groupBy("conv_id", "role").agg(F.count("*").alias("n"))
    counts = per.groupBy("conv_id").agg(F.map_from_entries(F.collect_list(F.struct("role", "n"))).alias("m"))
    return counts.select("conv_id", F.coalesce(F.try_element_at("m", F.lit("user")), F.lit(0)).alias("user_turns"), F.size(F.map_keys("m")).cast("long").alias("n_roles"))


@_op("fn_json", "select event_id, cast(len(json_keys(props)) as bigint) as n_keys from events")
def fn_json(t: Tables) -> DataFrame:
    return t("events").select("event_id", F.coalesce(F.size(F.json_object_keys("props")), F.lit(0)).cast("long").alias("n_keys"))


@_op("fn_variant", "select event_id, json_type(props) = 'OBJECT' as is_object from events")
def fn_variant(t: Tables) -> DataFrame:
    return t("events").select("event_id", F.schema_of_variant(F.parse_json("props")).startswith("OBJECT").alias("is_object"))


@_op("fn_url_host", "select page_id, regexp_extract(url, '://([^/?#]*)', 1) as host, regexp_extract(url, '^([a-z]+):', 1) as scheme from pages")
def fn_url_host(t: Tables) -> DataFrame:
    return t("pages").select("page_id", F.parse_url("url", F.lit("HOST")).alias("host"), F.parse_url("url", F.lit("PROTOCOL")).alias("scheme"))


@_op("fn_vector_dot", "select vec_id, round(list_sum(list_transform(embedding, lambda x: cast(x as double) * cast(x as double))), 3) as norm2 from embeddings")
def fn_vector_dot(t: Tables) -> DataFrame:
    e = F.transform("embedding", lambda x: x.cast("double"))
    return t("embeddings").select("vec_id", F.round(F.aggregate(F.zip_with(e, e, lambda a, b: a * b), F.lit(0.0), lambda s, x: s + x), 3).alias("norm2"))


@_op("reach_recursive", "select a.conv_id, a.turn as from_turn, b.turn as to_turn from conversations a join conversations b on a.conv_id = b.conv_id and b.turn >= a.turn")
def reach_recursive(t: Tables) -> DataFrame:
    """Turns reachable from each turn over ``next``: the frontier is joined anew until it is empty, a written table a round.

    A recursive query would end at the session's limits on levels and rows; this one has none. Rounds follow the longest chain.
    """
    following = kept(t("conversations").selectExpr("conv_id", "turn as at", "lead(turn) over (partition by conv_id order by turn) as following").where("following is not null"))
    found = frontier = t("conversations").selectExpr("conv_id", "turn as from_turn", "turn as to_turn")
    while True:
        frontier = kept(frontier.withColumnRenamed("to_turn", "at").join(following, ["conv_id", "at"]).selectExpr("conv_id", "from_turn", "following as to_turn"))
        if frontier.isEmpty():
            return found
        found = found.unionAll(frontier)
