"""General operators around the products, each on the given tables: DataFrame form, and SQL for the comparison.

CATALOGUE maps an id to (function(spark, tables) -> DataFrame, SQL or None); tables(name) reads a table.
"""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from ..workloads import definition

C = F.col
SP = definition("SP", "duck")
W = Window


def _m(spark, t, name):
    for x in ("lineitem", "orders", "customer", "supplier", "events", "embeddings", "pages"):
        t(x).createOrReplaceTempView(x)
    return spark.sql(definition(name, "spark"))


def hash4(c: str) -> str:
    return f"(({c} * 2654435761) % 4294967296) div 65536 % 4"


CATALOGUE: dict[str, tuple] = {}


def add(name: str, sql: str | None):
    def keep(f):
        CATALOGUE[name] = (f, sql)
        return f

    return keep


# ---------------------------------------------------------------- filters and projections
add("O10_value_filter", f'select * from ({SP}) where v >= 60')(lambda s, t: _m(s, t, "SP").where("v >= 60"))
add("O11_band_filter", f'select * from ({SP}) where abs(20 * "row" - col) <= 200')(lambda s, t: _m(s, t, "SP").where("abs(20 * row - col) <= 200"))
add("O12_hash_prune", f'select * from ({SP}) where (("row" * 2654435761) % 4294967296) // 65536 % 4 = 0')(lambda s, t: _m(s, t, "SP").where(hash4("row") + " = 0"))
add("O13_project", "select l_orderkey as k, l_quantity * l_extendedprice as gross, l_discount as d from lineitem")(lambda s, t: t("lineitem").withColumn("gross", C("l_quantity") * C("l_extendedprice")).withColumnRenamed("l_discount", "d").select(C("l_orderkey").alias("k"), "gross", "d"))
add("O14_string_predicates", "select p_partkey, p_brand, p_type from part where p_size between 10 and 20 and p_brand in ('Brand#11','Brand#12','Brand#13','Brand#21') and (p_type like '%STEEL' or regexp_matches(p_type, '^(ECONOMY|PROMO)') or starts_with(p_name, 'a'))")(lambda s, t: t("part").where(C("p_size").between(10, 20) & C("p_brand").isin("Brand#11", "Brand#12", "Brand#13", "Brand#21") & (C("p_type").like("%STEEL") | C("p_type").rlike("^(ECONOMY|PROMO)") | C("p_name").startswith("a"))).select("p_partkey", "p_brand", "p_type"))
add("O15_null_tests", "select c_custkey, count(o_orderkey) as n, count(case when o_orderkey is null then 1 end) as missing, bool_and(nullif(o_orderstatus, 'F') is not distinct from o_orderstatus) as never_f from customer left join orders on c_custkey = o_custkey group by 1")(
    lambda s, t: t("customer").join(t("orders"), C("c_custkey") == C("o_custkey"), "left").groupBy("c_custkey").agg(F.count("o_orderkey").alias("n"), F.count_if(C("o_orderkey").isNull()).alias("missing"), F.bool_and(F.nullif(C("o_orderstatus"), F.lit("F")).eqNullSafe(C("o_orderstatus"))).alias("never_f"))
)
_SUB = "select o_orderkey, o_totalprice from orders o where o_totalprice > (select avg(o_totalprice) from orders) and o_custkey in (select c_custkey from customer where c_acctbal > 0) and exists (select 1 from lineitem where l_orderkey = o.o_orderkey and l_quantity > 45) and not exists (select 1 from lineitem where l_orderkey = o.o_orderkey and l_returnflag = 'R')"


@add("O16_subqueries", _SUB)
def _sub(s, t):
    for x in ("orders", "customer", "lineitem"):
        t(x).createOrReplaceTempView(x)
    return s.sql(_SUB)


add("O17_mask", f'select m.* from ({SP}) m where exists (select 1 from ({SP}) k where k."row" = m."row" and k.col = m.col + 1)')(lambda s, t: (lambda m: m.join(m.select("row", (C("col") - 1).alias("col")), ["row", "col"], "left_semi"))(_m(s, t, "SP")))

# ---------------------------------------------------------------- joins
_LO = "select o_orderstatus, count(*) as n, sum(l_quantity) as q from lineitem join orders on l_orderkey = o_orderkey group by 1"


def _lo(s, t, hint=None):
    o = t("orders").select("o_orderkey", "o_orderstatus")
    return t("lineitem").join(o.hint(hint) if hint else o, C("l_orderkey") == C("o_orderkey")).groupBy("o_orderstatus").agg(F.count(F.lit(1)).alias("n"), F.sum("l_quantity").alias("q"))


add("O20_inner_join", _LO)(_lo)
add("O21_broadcast_join", "select n_name, count(*) as n from customer join nation on c_nationkey = n_nationkey group by 1")(lambda s, t: t("customer").join(F.broadcast(t("nation")), C("c_nationkey") == C("n_nationkey")).groupBy("n_name").agg(F.count(F.lit(1)).alias("n")))
add("O22_sort_merge_join", _LO)(lambda s, t: _lo(s, t, "merge"))
add("O23_shuffled_hash_join", _LO)(lambda s, t: _lo(s, t, "shuffle_hash"))
for _how in ("left", "right", "full"):
    add(f"O24_{_how}_outer", f"select c_custkey, o_orderkey from customer {_how} join orders on c_custkey = o_custkey")(lambda s, t, how=_how: t("customer").join(t("orders"), C("c_custkey") == C("o_custkey"), how).select("c_custkey", "o_orderkey"))
add("O25_left_semi", "select p_partkey from part where exists (select 1 from lineitem where l_partkey = p_partkey and l_quantity >= 49)")(lambda s, t: t("part").join(t("lineitem").where("l_quantity >= 49"), C("p_partkey") == C("l_partkey"), "left_semi").select("p_partkey"))
add("O26_left_anti", "select p_partkey from part where not exists (select 1 from lineitem where l_partkey = p_partkey and l_quantity >= 49)")(lambda s, t: t("part").join(t("lineitem").where("l_quantity >= 49"), C("p_partkey") == C("l_partkey"), "left_anti").select("p_partkey"))
add("O27_cross_join", "select n_name, r_name from nation, region")(lambda s, t: t("nation").crossJoin(F.broadcast(t("region"))).select("n_name", "r_name"))
add("O28_theta_join", "select a.n_nationkey as a, b.n_nationkey as b from nation a join nation b on a.n_regionkey < b.n_regionkey")(lambda s, t: (lambda a, b: a.join(F.broadcast(b), C("ra") < C("rb")).select("a", "b"))(t("nation").select(C("n_nationkey").alias("a"), C("n_regionkey").alias("ra")), t("nation").select(C("n_nationkey").alias("b"), C("n_regionkey").alias("rb"))))


def range_join(x, y, at: str, low: str, high: str, width: float):
    """x.at within y.[low, high]: both sides go to bins of `width`, an equi-join on the bin, then the exact test."""
    x = x.withColumn("_bin", F.floor(C(at) / width))
    y = y.withColumn("_bin", F.explode(F.sequence(F.floor(C(low) / width), F.floor(C(high) / width))))
    return x.join(y, "_bin").where(C(at).between(C(low), C(high))).drop("_bin")


add("O29_range_join", "select p_partkey, s_suppkey from part join supplier on p_retailprice between s_acctbal - 5 and s_acctbal + 5")(lambda s, t: range_join(t("part").select("p_partkey", "p_retailprice"), t("supplier").select("s_suppkey", (C("s_acctbal") - 5).alias("lo"), (C("s_acctbal") + 5).alias("hi")), "p_retailprice", "lo", "hi", 20.0).select("p_partkey", "s_suppkey"))


def as_of(left, right, keys: list[str], at: str, value: str):
    """Each left row with the latest right value not after it: one union, one sort per key, no pairs."""
    both = left.withColumn("_v", F.lit(None).cast(right.schema[value].dataType)).withColumn("_side", F.lit(1)).unionByName(right.select(*keys, at, C(value).alias("_v")).withColumn("_side", F.lit(0)), allowMissingColumns=True)
    w = W.partitionBy(*keys).orderBy(at, "_side").rowsBetween(W.unboundedPreceding, 0)
    return both.withColumn("_last", F.last("_v", ignorenulls=True).over(w)).where("_side = 1").drop("_v", "_side").withColumnRenamed("_last", value)


add("O31_as_of_join", "select e.event_id, p.value as last_purchase from (select * from events where event_type = 'view') e asof left join (select user_id, ts, max(value) as value from events where event_type = 'purchase' group by 1, 2) p on e.user_id = p.user_id and e.ts >= p.ts")(
    lambda s, t: as_of(t("events").where("event_type = 'view'").select("event_id", "user_id", "ts"), t("events").where("event_type = 'purchase'").groupBy("user_id", "ts").agg(F.max("value").alias("last_purchase")), ["user_id"], "ts", "last_purchase").select("event_id", "last_purchase")
)


def _interval(s, t):
    e = t("events").select("user_id", "event_id", "event_type", F.unix_seconds(C("ts").cast("timestamp")).alias("at"))
    a = e.where("event_type = 'click'").withColumn("_h", F.expr("at div 3600"))
    b = e.where("event_type = 'error'").select(C("user_id").alias("u"), C("event_id").alias("error_id"), C("at").alias("bt")).withColumn("_h", F.explode(F.array(*[F.expr(f"bt div 3600 + {k}") for k in (-1, 0, 1)])))
    return a.join(b, (a["_h"] == b["_h"]) & (C("user_id") == C("u")) & (F.abs(C("at") - C("bt")) <= 3600)).select(C("event_id").alias("click_id"), "error_id")


add("O32_interval_join", "select a.event_id as click_id, b.event_id as error_id from events a join events b on a.user_id = b.user_id and a.event_type = 'click' and b.event_type = 'error' and abs(epoch(date_trunc('second', a.ts)) - epoch(date_trunc('second', b.ts))) <= 3600")(_interval)
add("O33_self_join", "select a.l_partkey as p, b.l_partkey as q, count(*) as n from lineitem a join lineitem b on a.l_orderkey = b.l_orderkey and a.l_partkey < b.l_partkey group by 1, 2")(
    lambda s, t: t("lineitem").select("l_orderkey", C("l_partkey").alias("p")).join(t("lineitem").select("l_orderkey", C("l_partkey").alias("q")), "l_orderkey").where("p < q").groupBy("p", "q").agg(F.count(F.lit(1)).alias("n"))
)
add("O34_multi_way_join", definition("NN", "duck"))(lambda s, t: _m(s, t, "NN"))
add("O36_using_join", "select r_name, count(*) as n from nation join (select r_regionkey as n_regionkey, r_name from region) using (n_regionkey) group by 1")(lambda s, t: t("nation").join(t("region").withColumnRenamed("r_regionkey", "n_regionkey"), ["n_regionkey"]).groupBy("r_name").agg(F.count(F.lit(1)).alias("n")))
add("O37_lateral", "select vec_id, count(*) as positive from embeddings, unnest(embedding) u(x) where x > 0 group by 1")(lambda s, t: t("embeddings").select("vec_id", F.explode("embedding").alias("x")).where("x > 0").groupBy("vec_id").agg(F.count(F.lit(1)).alias("positive")))

# ---------------------------------------------------------------- aggregation
add("O40_hash_aggregate", "select l_returnflag, l_linestatus, sum(l_quantity) as q, count(*) as n, min(l_extendedprice) as lo, max(l_extendedprice) as hi, round(avg(l_quantity), 6) as mean from lineitem group by 1, 2")(lambda s, t: t("lineitem").groupBy("l_returnflag", "l_linestatus").agg(F.sum("l_quantity").alias("q"), F.count(F.lit(1)).alias("n"), F.min("l_extendedprice").alias("lo"), F.max("l_extendedprice").alias("hi"), F.round(F.avg("l_quantity"), 6).alias("mean")))
add("O41_collect", "select o_custkey, array_to_string(list_sort(list(o_orderkey)), ',') as orders from orders group by 1")(lambda s, t: t("orders").groupBy("o_custkey").agg(F.array_join(F.sort_array(F.collect_list("o_orderkey")).cast("array<string>"), ",").alias("orders")))
add("O42_distinct_aggregate", "select l_suppkey, count(distinct l_partkey) as parts, sum(distinct l_quantity) as q from lineitem group by 1")(lambda s, t: t("lineitem").groupBy("l_suppkey").agg(F.count_distinct("l_partkey").alias("parts"), F.sum_distinct("l_quantity").alias("q")))
add("O43_approximate_distinct", None)(lambda s, t: t("lineitem").groupBy("l_returnflag").agg(F.approx_count_distinct("l_partkey", 0.02).alias("parts"), F.hll_sketch_estimate(F.hll_sketch_agg("l_orderkey")).alias("orders")))
add("O44_moments", "select l_returnflag, round(var_pop(l_quantity), 4) as var, round(stddev_samp(l_quantity), 4) as dev, round(covar_pop(l_quantity, l_discount), 4) as cov, round(corr(l_quantity, l_extendedprice), 4) as cor from lineitem group by 1")(lambda s, t: t("lineitem").groupBy("l_returnflag").agg(*[F.round(e, 4).alias(n) for e, n in ((F.var_pop("l_quantity"), "var"), (F.stddev_samp("l_quantity"), "dev"), (F.covar_pop("l_quantity", "l_discount"), "cov"), (F.corr("l_quantity", "l_extendedprice"), "cor"))]))
add("O45_percentiles", "select o_orderpriority, round(quantile_cont(o_totalprice, 0.25), 4) as q1, round(median(o_totalprice), 4) as q2 from orders group by 1")(lambda s, t: t("orders").groupBy("o_orderpriority").agg(F.round(F.percentile("o_totalprice", 0.25), 4).alias("q1"), F.round(F.median("o_totalprice"), 4).alias("q2")))
add("O46_min_by", "select o_custkey, arg_min(o_orderkey, o_orderkey + 0) as first_order, arg_max(o_orderkey, o_orderkey + 0) as last_order from orders group by 1")(lambda s, t: t("orders").groupBy("o_custkey").agg(F.min_by("o_orderkey", C("o_orderkey")).alias("first_order"), F.max_by("o_orderkey", C("o_orderkey")).alias("last_order")))
add("O47_bit_aggregates", "select l_suppkey, bit_or(l_partkey) as o, bit_and(l_partkey) as a, bit_xor(l_partkey) as x, bool_or(l_quantity > 49) as some, bool_and(l_quantity > 0) as every_one from lineitem group by 1")(lambda s, t: t("lineitem").groupBy("l_suppkey").agg(F.bit_or("l_partkey").alias("o"), F.bit_and("l_partkey").alias("a"), F.bit_xor("l_partkey").alias("x"), F.bool_or(C("l_quantity") > 49).alias("some"), F.every(C("l_quantity") > 0).alias("every_one")))
add("O48_conditional_aggregate", "select l_suppkey, count(*) filter (where l_returnflag = 'R') as returned, coalesce(sum(l_quantity) filter (where l_linestatus = 'O'), 0) as open_q from lineitem group by 1")(lambda s, t: t("lineitem").groupBy("l_suppkey").agg(F.count_if(C("l_returnflag") == "R").alias("returned"), F.coalesce(F.sum(F.when(C("l_linestatus") == "O", C("l_quantity"))), F.lit(0.0)).alias("open_q")))
_GS = "select l_returnflag, l_linestatus, grouping(l_returnflag) as g, count(*) as n from lineitem group by grouping sets ((l_returnflag, l_linestatus), (l_returnflag), ())"


@add("O49_grouping_sets", _GS.replace("grouping(l_returnflag) as g", "cast(grouping(l_returnflag) as tinyint) as g"))
def _gs(s, t):
    t("lineitem").createOrReplaceTempView("lineitem")
    return s.sql(_GS)


add("O50_cube", "select l_returnflag, l_linestatus, sum(l_quantity) as q from lineitem group by cube (l_returnflag, l_linestatus)")(lambda s, t: t("lineitem").cube("l_returnflag", "l_linestatus").agg(F.sum("l_quantity").alias("q")))
add("O51_rollup", "select r_name, n_name, count(*) as n from nation join region on n_regionkey = r_regionkey group by rollup (r_name, n_name)")(lambda s, t: t("nation").join(t("region"), C("n_regionkey") == C("r_regionkey")).rollup("r_name", "n_name").agg(F.count(F.lit(1)).alias("n")))
add("O52_pivot", "select user_id, count(*) filter (where event_type = 'click') as click, count(*) filter (where event_type = 'view') as view from events where event_type in ('click', 'view') group by 1")(lambda s, t: t("events").where(C("event_type").isin("click", "view")).groupBy("user_id").pivot("event_type", ["click", "view"]).agg(F.count(F.lit(1))).fillna(0))
add("O52_unpivot", "select s_suppkey, 'nation' as what, cast(s_nationkey as double) as x from supplier union all select s_suppkey, 'balance', s_acctbal from supplier")(lambda s, t: t("supplier").select("s_suppkey", C("s_nationkey").cast("double").alias("nation"), C("s_acctbal").alias("balance")).unpivot("s_suppkey", ["nation", "balance"], "what", "x"))
add("O53_having", "select l_partkey, sum(l_quantity) as q from lineitem group by 1 having sum(l_quantity) > 900")(lambda s, t: t("lineitem").groupBy("l_partkey").agg(F.sum("l_quantity").alias("q")).where("q > 900"))

# ---------------------------------------------------------------- windows


def _oc():
    return W.partitionBy("o_custkey").orderBy("o_orderkey")


_ow = "over (partition by o_custkey order by o_orderkey"
add("O60_ranks", f"select o_orderkey, row_number() {_ow}) as rn, rank() over (partition by o_custkey order by o_orderpriority) as rk, dense_rank() over (partition by o_custkey order by o_orderpriority) as dr from orders")(lambda s, t: t("orders").select("o_orderkey", F.row_number().over(_oc()).alias("rn"), F.rank().over(W.partitionBy("o_custkey").orderBy("o_orderpriority")).alias("rk"), F.dense_rank().over(W.partitionBy("o_custkey").orderBy("o_orderpriority")).alias("dr")))
add("O61_distribution_ranks", f"select o_orderkey, ntile(4) {_ow}) as quarter, round(percent_rank() {_ow}), 6) as pr, round(cume_dist() {_ow}), 6) as cd from orders")(lambda s, t: t("orders").select("o_orderkey", F.ntile(4).over(_oc()).alias("quarter"), F.round(F.percent_rank().over(_oc()), 6).alias("pr"), F.round(F.cume_dist().over(_oc()), 6).alias("cd")))
add("O62_lag_lead", f"select o_orderkey, lag(o_orderkey) {_ow}) as before, lead(o_orderkey, 2, -1) {_ow}) as after from orders")(lambda s, t: t("orders").select("o_orderkey", F.lag("o_orderkey").over(_oc()).alias("before"), F.lead("o_orderkey", 2, -1).over(_oc()).alias("after")))
_full = "rows between unbounded preceding and unbounded following)"
add("O63_first_last_nth", f"select o_orderkey, first_value(o_orderkey) {_ow} {_full} as f, last_value(o_orderkey) {_ow} {_full} as l, nth_value(o_orderkey, 2) {_ow} {_full} as n from orders")(lambda s, t: (lambda w: t("orders").select("o_orderkey", F.first("o_orderkey").over(w).alias("f"), F.last("o_orderkey").over(w).alias("l"), F.nth_value("o_orderkey", 2).over(w).alias("n")))(_oc().rowsBetween(W.unboundedPreceding, W.unboundedFollowing)))
add("O64_running_sum", "select l_orderkey, l_linenumber, l_partkey, sum(l_quantity) over (partition by l_orderkey order by l_linenumber, l_partkey, l_suppkey, l_quantity rows unbounded preceding) as run from lineitem")(lambda s, t: t("lineitem").select("l_orderkey", "l_linenumber", "l_partkey", F.sum("l_quantity").over(W.partitionBy("l_orderkey").orderBy("l_linenumber", "l_partkey", "l_suppkey", "l_quantity").rowsBetween(W.unboundedPreceding, 0)).alias("run")))
add("O65_moving_average", f"select o_orderkey, round(avg(o_custkey * 1.0 + o_orderkey) {_ow} rows between 2 preceding and 2 following), 6) as m from orders")(lambda s, t: t("orders").select("o_orderkey", F.round(F.avg(C("o_custkey").cast("double") + C("o_orderkey")).over(_oc().rowsBetween(-2, 2)), 6).alias("m")))
add("O66_range_frame", "select event_id, count(*) over (partition by user_id order by cast(floor(epoch(ts)) as bigint) range between 3600 preceding and current row) as last_hour from events")(lambda s, t: t("events").select("event_id", F.count(F.lit(1)).over(W.partitionBy("user_id").orderBy(F.unix_seconds(C("ts").cast("timestamp"))).rangeBetween(-3600, 0)).alias("last_hour")))

# ---------------------------------------------------------------- order, top-k, set operations
add("O70_total_order", "select o_orderkey, o_totalprice from orders order by o_totalprice desc nulls last, o_orderkey")(lambda s, t: t("orders").select("o_orderkey", "o_totalprice").orderBy(C("o_totalprice").desc_nulls_last(), "o_orderkey"))
add("O71_sort_within_partitions", SP)(lambda s, t: _m(s, t, "SP").repartition("col").sortWithinPartitions("col", "row"))
add("O72_top_k", f'select * from ({SP}) order by v desc, "row", col limit 25')(lambda s, t: _m(s, t, "SP").orderBy(C("v").desc(), "row", "col").limit(25))
add("O73_top_k_per_row", f'select "row", col, v from (select *, row_number() over (partition by "row" order by v desc, col) as k from ({SP})) where k <= 3')(lambda s, t: _m(s, t, "SP").withColumn("k", F.row_number().over(W.partitionBy("row").orderBy(C("v").desc(), "col"))).where("k <= 3").drop("k"))
add("O74_limit_offset", "select o_orderkey from orders order by o_orderkey limit 10 offset 5")(lambda s, t: t("orders").select("o_orderkey").orderBy("o_orderkey").offset(5).limit(10))
add("O75_union", "select c_nationkey as k from customer union all select s_nationkey from supplier")(lambda s, t: t("customer").select(C("c_nationkey").alias("k")).unionByName(t("supplier").select(C("s_nationkey").alias("k"))))
for _n, _sql, _f in (("intersect", "intersect", "intersect"), ("except", "except", "subtract"), ("intersect_all", "intersect all", "intersectAll"), ("except_all", "except all", "exceptAll")):
    add(f"O76_{_n}", f"select c_nationkey as k from customer {_sql} select s_nationkey from supplier")(lambda s, t, f=_f: getattr(t("customer").select(C("c_nationkey").alias("k")), f)(t("supplier").select(C("s_nationkey").alias("k"))))
add("O77_distinct", "select distinct l_suppkey, l_returnflag from lineitem")(lambda s, t: t("lineitem").dropDuplicates(["l_suppkey", "l_returnflag"]).select("l_suppkey", "l_returnflag"))
add("O78_hash_sample", "select l_orderkey, l_partkey from lineitem where ((l_orderkey * 2654435761) % 4294967296) // 65536 % 4 = 1")(lambda s, t: t("lineitem").where(hash4("l_orderkey") + " = 1").select("l_orderkey", "l_partkey"))

# ---------------------------------------------------------------- scalar functions
add("O80_strings", "select p_partkey, lower(p_name) as a, upper(trim(p_brand)) as b, substr(p_type, 2, 4) as c, length(p_name) as d, concat_ws('-', p_brand, p_type) as e, replace(p_brand, '#', '/') as f, translate(p_brand, 'Bd', 'xy') as g, lpad(cast(p_size as varchar), 4, '0') as h, reverse(p_brand) as i, instr(p_type, 'E') as j from part")(
    lambda s, t: t("part").select("p_partkey", F.lower("p_name").alias("a"), F.upper(F.trim("p_brand")).alias("b"), F.substring("p_type", 2, 4).alias("c"), F.length("p_name").alias("d"), F.concat_ws("-", "p_brand", "p_type").alias("e"), F.replace(C("p_brand"), F.lit("#"), F.lit("/")).alias("f"), F.translate("p_brand", "Bd", "xy").alias("g"), F.lpad(C("p_size").cast("string"), 4, "0").alias("h"), F.reverse("p_brand").alias("i"), F.instr("p_type", "E").alias("j"))
)
add("O81_regex", r"""select doc_id, regexp_extract(text, '([a-zA-Z]+)', 1) as word, len(regexp_extract_all(text, '[0-9]+')) as numbers, len(regexp_replace(text, '[aeiou]', '', 'g')) as rest, len(string_split(text, ' ')) as pieces from documents""")(lambda s, t: t("documents").select("doc_id", F.regexp_extract("text", "([a-zA-Z]+)", 1).alias("word"), F.size(F.regexp_extract_all("text", F.lit("[0-9]+"), F.lit(0))).alias("numbers"), F.char_length(F.regexp_replace("text", "[aeiou]", "")).alias("rest"), F.size(F.split("text", " ", -1)).alias("pieces")))
add("O82_levenshtein_md5", "select p_partkey, levenshtein(p_brand, 'Brand#23') as d, md5(p_name) as h from part")(lambda s, t: t("part").select("p_partkey", F.levenshtein("p_brand", F.lit("Brand#23")).alias("d"), F.md5(C("p_name").cast("binary")).alias("h")))
add("O83_dates", "select o_orderkey, cast(date_trunc('month', o_orderdate) as date) as m, cast(date_diff('day', date '1992-01-01', cast(o_orderdate as date)) as int) as d, cast(cast(o_orderdate as date) + 10 as date) as later, cast(year(o_orderdate) as int) as y, cast(quarter(o_orderdate) as int) as q, make_date(cast(year(o_orderdate) as int), 1, 1) as start from orders")(
    lambda s, t: t("orders").select("o_orderkey", F.date_trunc("month", "o_orderdate").cast("date").alias("m"), F.datediff(C("o_orderdate").cast("date"), F.lit("1992-01-01").cast("date")).alias("d"), F.date_add(C("o_orderdate").cast("date"), 10).alias("later"), F.year("o_orderdate").alias("y"), F.quarter("o_orderdate").alias("q"), F.make_date(F.year("o_orderdate"), F.lit(1), F.lit(1)).alias("start"))
)
add("O84_math", "select l_orderkey, l_partkey, l_suppkey, l_linenumber, cast(floor(l_extendedprice) as bigint) as fl, cast(ceil(l_extendedprice) as bigint) as ce, l_partkey // 7 as dv, ((l_partkey - 50) % 7 + 7) % 7 as pm, round(sqrt(l_quantity), 6) as sq, round(log2(l_quantity), 6) as lg, greatest(l_partkey, l_suppkey) as g, least(l_partkey, l_suppkey) as l from lineitem")(
    lambda s, t: t("lineitem").select("l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", F.floor("l_extendedprice").alias("fl"), F.ceil("l_extendedprice").alias("ce"), F.expr("l_partkey div 7").alias("dv"), F.pmod(C("l_partkey") - 50, F.lit(7)).alias("pm"), F.round(F.sqrt("l_quantity"), 6).alias("sq"), F.round(F.log2("l_quantity"), 6).alias("lg"), F.greatest("l_partkey", "l_suppkey").alias("g"), F.least("l_partkey", "l_suppkey").alias("l"))
)
add("O85_bits", "select p_partkey, p_partkey << 3 as sl, p_partkey >> 2 as sr, xor(p_partkey, 255) as x, p_partkey & 12 as a, bit_count(p_partkey) as n from part")(lambda s, t: t("part").select("p_partkey", F.shiftleft("p_partkey", 3).alias("sl"), F.shiftright("p_partkey", 2).alias("sr"), C("p_partkey").bitwiseXOR(255).alias("x"), C("p_partkey").bitwiseAND(12).alias("a"), F.bit_count("p_partkey").cast("tinyint").alias("n")))
add("O86_arrays", "select vec_id, round(list_sum(list_transform(embedding, lambda x: cast(x as double) * x)), 4) as norm2, len(list_filter(embedding, lambda x: x > 0)) as positive, list_max(embedding) as top, len(embedding[1:5]) as head from embeddings")(
    lambda s, t: t("embeddings").select("vec_id", F.round(F.aggregate("embedding", F.lit(0.0), lambda a, x: a + x.cast("double") * x), 4).alias("norm2"), F.size(F.filter("embedding", lambda x: x > 0)).alias("positive"), F.array_max("embedding").alias("top"), F.size(F.slice("embedding", 1, 5)).alias("head"))
)
add("O87_maps", "select user_id, k, n * 2 as twice from (select user_id, event_type as k, count(*) as n from events group by 1, 2) where n > 1")(
    lambda s, t: t("events").groupBy("user_id", "event_type").agg(F.count(F.lit(1)).alias("n")).groupBy("user_id").agg(F.map_from_entries(F.collect_list(F.struct("event_type", "n"))).alias("m")).select("user_id", F.explode(F.transform_values(F.map_filter("m", lambda k, v: v > 1), lambda k, v: v * 2)).alias("k", "twice"))
)
add("O88_json", "select event_id, cast(json_extract(props, '$.k') as int) as k from events")(lambda s, t: t("events").select("event_id", F.from_json("props", "k int")["k"].alias("k")))
add("O89_structs", "select l_suppkey, max(l_quantity) as q, count(*) as n from lineitem group by 1")(lambda s, t: t("lineitem").groupBy("l_suppkey").agg(F.max(F.struct("l_quantity", "l_partkey")).alias("m"), F.count(F.lit(1)).alias("n")).select("l_suppkey", C("m.l_quantity").alias("q"), "n"))
add("O90_casts", "select l_orderkey, l_partkey, l_suppkey, l_linenumber, cast(l_extendedprice as decimal(12,2)) as money, case when l_quantity > 25 then 'many' else 'few' end as size, try_cast(l_returnflag as int) as nothing from lineitem")(lambda s, t: t("lineitem").select("l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", C("l_extendedprice").cast("decimal(12,2)").alias("money"), F.when(C("l_quantity") > 25, "many").otherwise("few").alias("size"), C("l_returnflag").try_cast("int").alias("nothing")))
