"""Queries of the product methods, baselines, measures and workloads, with SQL that says the same."""

from __future__ import annotations

from dataclasses import replace

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import workloads as wl
from .config import EngineConfig
from .functions import patterns
from .operators import baselines, dense_path, layout, sparse_path
from .operators.matrix import RelMatrix, canonical, cheaper_transpose, from_csr, nnz_histogram, profile, to_csr, transpose, value_policy
from .operators.multiply import MODES, chain, explain_plan, multiply, output_form, prepare
from .plans import cost, measures, rewrite
from .plans.kernel_table import KernelTable
from .sources.scratch import kept

CFG = EngineConfig()
TABLE = KernelTable.closed_form()
QUERIES: dict = {}
SQL: dict[str, str] = {}
CELL = 'select "row", col, v from ({})'


def add(name: str, sql: str | None = None):
    def keep(f):
        QUERIES[name] = f
        if sql:
            SQL[name] = sql
        return f

    return keep


def duck(name: str) -> str:
    return wl.definition(name, "duck")


def self_product(name: str) -> str:
    return wl.product_sql(duck(name), duck(name))


def m(spark: SparkSession, d: str, name: str) -> RelMatrix:
    return wl.matrix(spark, d, name)


# ---------------------------------------------------------------- layout
K = CFG.k_c
SUB = f'select "row", col // {K} as strip, count(*) as nnz from ({duck("SP")}) group by 1, 2'
RANKED = f'select *, row_number() over (partition by strip order by "row") - 1 as rank from ({SUB})'


def slices_sql(h: int, buckets: int = 100, effective: bool = False) -> str:
    cap = f"(count(*) * least({K}, 2000 - strip * {K}))" if effective else str(h * K)
    return f"select strip, rank // {h} as slice, count(*) as n_sub, cast(sum(nnz) as bigint) as nnz, cast(least({buckets - 1}, cast((sum(nnz) - 1) * {buckets} as bigint) // {cap}) as int) as bucket from ({RANKED}) group by strip, rank // {h}"


def labelled_sql(h: int) -> str:
    return f'select r."row", r.strip, r.rank // {h} as slice, s.bucket from ({RANKED}) r join ({slices_sql(h)}) s on r.strip = s.strip and r.rank // {h} = s.slice'


def label_cells_sql(h: int) -> str:
    return f'select c."row", c.col, c.v, l.strip, l.slice, l.bucket from ({duck("SP")}) c join ({labelled_sql(h)}) l on c."row" = l."row" and c.col // {K} = l.strip'


add("M1_build_matrix", duck("SP"))(lambda s, d: RelMatrix.of(wl.read_table(s, d, "lineitem"), "l_suppkey", "l_partkey", "l_quantity").df)
add("M2_canonical", 'select l_suppkey as "row", l_partkey as col, max(l_quantity) as v from lineitem group by 1, 2')(lambda s, d: canonical(wl.read_table(s, d, "lineitem").selectExpr("l_suppkey as row", "l_partkey as col", "l_quantity as v"), "max"))
add("M3_value_policy", f'select * from (select "row", col, case when v >= 40 then v else 0 end as v from ({duck("SP")})) where v <> 0')(lambda s, d: value_policy(m(s, d, "SP").df.withColumn("v", F.when(F.col("v") >= 40, F.col("v")).otherwise(0.0)), zeros="drop"))
add("M4_profile", f'select max("row") + 1 as n_rows, max(col) + 1 as n_cols, count(*) as nnz, min(v) as low, round(count(*) / ((max("row") + 1) * (max(col) + 1.0)), 8) as density from ({duck("SP")})')(lambda s, d: profile(m(s, d, "SP")).select("n_rows", "n_cols", "nnz", "low", F.round("density", 8).alias("density")))
add("M4_nnz_histogram", f'select nnz, count(*) as lines from (select "row", count(*) as nnz from ({duck("SP")}) group by 1) group by 1')(lambda s, d: nnz_histogram(m(s, d, "SP")))
add("M5_csr_roundtrip", duck("UH"))(lambda s, d: from_csr(to_csr(m(s, d, "UH"))).df)
add("M6_banded_rank", f'select "row", col, row_number() over (partition by "row" order by col) - 1 as rank from ({duck("OP")})')(lambda s, d: layout.banded_rank(m(s, d, "OP").df.select("row", "col"), ["row"], "col", 256))
add("M7_transpose", f'select col as "row", "row" as col, v from ({duck("SP")})')(lambda s, d: transpose(m(s, d, "SP")).df)
add("M8_cheaper_transpose", f"select case when (select count(*) from ({duck('UH')})) < (select count(*) from ({duck('SP')})) then 'left' else 'right' end as side")(lambda s, d: s.createDataFrame([(cheaper_transpose(m(s, d, "UH"), m(s, d, "SP")),)], "side string"))
add("M9_subrows", f'select "row", strip, nnz, cast(sum(nnz) over (order by "row", strip) - nnz as bigint) as start, cast(sum(nnz) over (order by "row", strip) as bigint) as "end" from ({SUB})')(lambda s, d: layout.subrow_ranges(m(s, d, "SP").df, K))
for _id, _h in (("M10_left_slices", CFG.m_r), ("M11_right_slices", CFG.n_r)):
    add(_id, f"select strip, slice, n_sub, nnz, bucket from ({slices_sql(_h)})")(lambda s, d, h=_h: (lambda x: layout.slices(layout.subrows(x.df, K), h, CFG, x.n_cols))(m(s, d, "SP").sized()).select("strip", "slice", "n_sub", "nnz", "bucket"))
add("M12_bucket", "select part, n, cast((n - 1) * 100 // 768 as int) as bucket from (select l_partkey as part, count(*) as n from lineitem group by 1)")(lambda s, d: wl.read_table(s, d, "lineitem").groupBy(F.col("l_partkey").alias("part")).agg(F.count(F.lit(1)).alias("n")).withColumn("bucket", layout.bucket_expr(F.col("n"), F.lit(768), 100)))
add("M13_effective_capacity", f"select strip, slice, n_sub, nnz, bucket from ({slices_sql(CFG.m_r, effective=True)})")(lambda s, d: (lambda x: layout.slices(layout.subrows(x.df, K), CFG.m_r, replace(CFG, capacity="effective"), x.n_cols))(m(s, d, "SP").sized()).select("strip", "slice", "n_sub", "nnz", "bucket"))
add("M14_skipped_subrows", f"select cast(100 * 32 as bigint) as all_subrows, count(*) as filled, 100 * 32 - count(*) as skipped from ({SUB})")(lambda s, d: (lambda x: layout.skipped_subrows(x.df, x.n_rows, x.n_cols, K))(m(s, d, "SP").sized()))


def _bits(s, d, h=CFG.m_r):
    x = m(s, d, "SP").sized()
    sub = layout.subrows(x.df, K)
    return layout.bitset_words(x.df, layout.label(sub, layout.slices(sub, h, CFG, x.n_cols), h), K)


add("M15_bitset_words", f"select strip, slice, cast(0 as bigint) as word, bit_count(bit_or(cast(1 as hugeint) << cast(col - strip * {K} as int))) as filled from ({label_cells_sql(CFG.m_r)}) group by 1, 2")(lambda s, d: _bits(s, d).select("strip", "slice", "word", F.bit_count("bits").cast("tinyint").alias("filled")))
HOURS = "select user_id, bit_or(case when event_type = '{}' then {} end) as w from events group by 1"


def _common_hours(s, d):
    """Hours of the day at which a user both viewed and bought: places set in two words of bits."""
    word = lambda kind: F.bit_or(F.when(F.col("event_type") == kind, F.expr("shiftleft(1L, hour(ts))")))
    words = wl.read_table(s, d, "events").groupBy("user_id").agg(word("view").alias("x"), word("purchase").alias("y"))
    return words.select("user_id", F.explode(layout.common_columns(F.col("x"), F.col("y"))).alias("place"))


_WORD = [HOURS.format(k, "cast(1 as bigint) << cast(hour(ts) as int)") for k in ("view", "purchase")]
add("M16_common_columns", f"select user_id, cast(place as int) as place from ({_WORD[0]}) a join ({_WORD[1]}) b using (user_id), range(24) t(place) where ((a.w & b.w) >> cast(place as int)) & 1 = 1")(_common_hours)


def _cells(s, d, h, name="SP"):
    return prepare(m(s, d, name).sized(), h, CFG).cells


add("M17_labelled_subrows", labelled_sql(CFG.m_r))(lambda s, d: layout.label(*(lambda x, sub: (sub, layout.slices(sub, CFG.m_r, CFG, x.n_cols)))(*(lambda x: (x, layout.subrows(x.df, K)))(m(s, d, "SP").sized())), CFG.m_r).select("row", "strip", "slice", "bucket"))
add("M18_bucket_columns", f"select \"row\", col, v, bucket from ({label_cells_sql(CFG.n_r)})")(lambda s, d: layout.bucket_columns(_cells(s, d, CFG.n_r)).select("row", "col", "v", "bucket"))
add("M19_bucket_offsets", f'select col, bucket, cast(sum(n) over (partition by col order by bucket) - n as bigint) as start, cast(sum(n) over (partition by col order by bucket) as bigint) as "end" from (select col, bucket, count(*) as n from ({label_cells_sql(CFG.n_r)}) group by 1, 2)')(lambda s, d: layout.bucket_offsets(_cells(s, d, CFG.n_r)))
add("M20_tiles", None)(lambda s, d: dense_path.dense_tiles(m(s, d, "SP").df, 512).select("I", "J", F.octet_length("payload").alias("bytes")))

# ---------------------------------------------------------------- products
for _name in ("SP", "SD", "CM", "UH", "UT", "EM", "NN", "PM"):
    add(f"M22_multiply_{_name.lower()}", self_product(_name))(lambda s, d, n=_name: (lambda x: multiply(x, x))(m(s, d, n)))
for _mode in MODES:
    add(f"M36_mode_{_mode}", self_product("UH"))(lambda s, d, mode=_mode: (lambda x: multiply(x, x, mode=mode))(m(s, d, "UH")))
SS_ONLY = f'select a."row" as "row", b."row" as col, sum(a.v * b.v) as v from ({label_cells_sql(CFG.m_r)}) a join ({label_cells_sql(CFG.n_r)}) b on a.col = b.col where {{}} 20 * (a.bucket + 1) <= 100 and 20 * (b.bucket + 1) <= 100 {{}} group by 1, 2'
add("M29_sparse_route", SS_ONLY.format("", ""))(lambda s, d: sparse_path.sparse_route(_cells(s, d, CFG.m_r), _cells(s, d, CFG.n_r), TABLE))
add("M23_dense_route", SS_ONLY.format("not (", ")"))(lambda s, d: dense_path.dense_route(_cells(s, d, CFG.m_r), _cells(s, d, CFG.n_r), CFG, TABLE.kernel))
KERNEL = "case when 20 * (a.bucket + 1) <= 100 and 20 * (b.bucket + 1) <= 100 then 'SS' when 2 * least(a.bucket + 1, b.bucket + 1) >= 100 then 'DD' when a.bucket <= b.bucket then 'SD' else 'DS' end"
PAIRS = f"select {KERNEL} as kernel, a.nnz as na, b.nnz as nb, a.n_sub as ha, b.n_sub as hb, least({K}, 2000 - a.strip * {K}) as w from ({slices_sql(CFG.m_r)}) a join ({slices_sql(CFG.n_r)}) b on a.strip = b.strip"
ESTIMATE = f"select coalesce(sum(case kernel when 'SD' then na * hb when 'DS' then ha * nb when 'DD' then ha * hb * w end), 0)::double as dense_m, round(coalesce(sum(case when kernel = 'SS' then na * nb / w::double end), 0)::double, 6) as sparse_m, " + ", ".join(f"count(*) filter (where kernel = '{k}') as pairs_{k.lower()}" for k in ("SS", "SD", "DS", "DD")) + f" from ({PAIRS})"


def _slices(s, d, name):
    x = m(s, d, name).sized()
    cfg = CFG.fitted(x.n_cols)
    return tuple(layout.slices(layout.subrows(x.df, cfg.k_c), h, cfg, x.n_cols) for h in (cfg.m_r, cfg.n_r))


add("M28_kernel_of_pairs", f"select kernel, count(*) as pairs from ({PAIRS}) group by 1")(lambda s, d: cost.pair_costs(*_slices(s, d, "SP"), TABLE).groupBy("kernel").agg(F.sum("pairs").alias("pairs")))
add("M30_estimate", ESTIMATE)(lambda s, d: cost.estimate(*_slices(s, d, "SP"), TABLE).withColumn("sparse_m", F.round("sparse_m", 6)))
add("M30_exact_products", f"select cast(sum(x * y) as bigint) as products from (select col, count(*) as x from ({duck('SP')}) group by 1) join (select col, count(*) as y from ({duck('SP')}) group by 1) using (col)")(lambda s, d: (lambda x: cost.exact_products(x, x))(m(s, d, "SP").df))


def _plans(s, d):
    out = None
    for name in ("SP", "UH", "EM", "NN", "CM"):
        x = m(s, d, name)
        row = explain_plan(x, x).select(F.lit(name).alias("matrix"), "mode", "dense_m")
        out = row if out is None else out.union(row)
    return out


# decisions at scale factor 0.01, from the tables' own figures (other scales decide anew)
add("M35_plan", None)(_plans)
add("M31_guard_dense", "select 'spgemm' as mode")(lambda s, d: (lambda x: explain_plan(x, x, replace(CFG, min_dense=1e18)).select("mode"))(m(s, d, "UH")))
add("M32_guard_sparse", "select 'dense_only' as mode")(lambda s, d: (lambda x: explain_plan(x, x, replace(CFG, sparse_ratio=1e9)).select("mode"))(m(s, d, "UH")))
add("M33_fallback_sparse", self_product("UH"))(lambda s, d: (lambda x: multiply(x, x, replace(CFG, min_dense=1e18)))(m(s, d, "UH")))
add("M34_fallback_gemm", self_product("NN"))(lambda s, d: (lambda x: multiply(x, x))(m(s, d, "NN")))
add("M37_form_ab", wl.product_sql(duck("CM"), f'select col as "row", "row" as col, v from ({duck("UT")})').replace("a.col = b.col", "a.col = b.col"))(lambda s, d: multiply(RelMatrix(m(s, d, "CM").df), RelMatrix(m(s, d, "UT").df), form="AB"))
add("M37_form_atb", wl.product_sql(*[f'select col as "row", "row" as col, v from ({duck(n)})' for n in ("UT", "UH")]))(lambda s, d: multiply(m(s, d, "UT"), m(s, d, "UH"), form="AtB"))
add("M38_three_dimensional", self_product("SP"))(lambda s, d: sparse_path.salted_join_aggregate(m(s, d, "SP").df, m(s, d, "SP").df, 4))
add("M39_dense_output", f'select count(*) as tiles, cast(sum(bytes) as bigint) as bytes from (select "row" // 32 as i, col // 32 as j, 32 * 32 * 8 as bytes from ({self_product("SP")}) group by 1, 2)')(lambda s, d: (lambda x: dense_path.dense_tiles(multiply(x, x), 32).agg(F.count(F.lit(1)).alias("tiles"), F.sum(F.octet_length("payload")).alias("bytes")))(m(s, d, "SP")))
add("M40_count_output", f"select count(*) as cells from ({self_product('SP')})")(lambda s, d: sparse_path.count_output(m(s, d, "SP").df, m(s, d, "SP").df))
add("M41_auto_output", "select 'dense' as form")(lambda s, d: (lambda x: s.createDataFrame([(output_form(multiply(x, x), 100, 100, 1 << 20)[0],)], "form string"))(m(s, d, "NN")))
SIGNED = 'select "row", col, case when (("row" + col) % 2) = 0 then v else -v end as v from ({})'


def _signed(s, d):
    x = m(s, d, "UH")
    return RelMatrix(x.df.withColumn("v", F.when((F.col("row") + F.col("col")) % 2 == 0, F.col("v")).otherwise(-F.col("v"))))


add("M42_structural_zeros", wl.product_sql(SIGNED.format(duck("UH")), f'select "row", col, 1.0 as v from ({duck("UH")})'))(lambda s, d: multiply(_signed(s, d), RelMatrix(m(s, d, "UH").df.withColumn("v", F.lit(1.0))), mode="hybrid"))
add("M42_nonzero_output", wl.product_sql(SIGNED.format(duck("UH")), duck("UH")) + " having sum(a.v * b.v) <> 0")(lambda s, d: multiply(_signed(s, d), m(s, d, "UH"), mode="dense_only", emit="nonzero"))
add("M43_non_square", wl.product_sql(duck("CM"), f'select o_custkey as "row", cast(month(o_orderdate) - 1 as bigint) as col, cast(count(*) as double) as v from orders group by 1, 2'))(lambda s, d: multiply(m(s, d, "CM"), RelMatrix.of(wl.read_table(s, d, "orders"), "o_custkey", "month(o_orderdate) - 1", "1.0d")))
add("M44_float", self_product("UH"))(lambda s, d: (lambda x: multiply(x, x, replace(CFG, dtype="float")))(m(s, d, "UH")))
add("M44_long", f'select "row", col, cast(v as bigint) as v from ({self_product("UH")})')(lambda s, d: (lambda x: multiply(x, x, mode="hybrid"))(RelMatrix(m(s, d, "UH").df.withColumn("v", F.col("v").cast("long")))))
add("M44_decimal", f'select "row", col, cast(v as decimal(38, 2)) as v from ({self_product("UT")})')(lambda s, d: (lambda x: multiply(x, x).withColumn("v", F.col("v").cast("decimal(38,2)")))(RelMatrix(m(s, d, "UT").df.withColumn("v", F.col("v").cast("decimal(12,2)")))))
NN3 = f"with n as ({duck('NN')}), p as (select a.\"row\" as \"row\", b.col as col, sum(a.v * b.v) as v from n a join n b on a.col = b.\"row\" group by 1, 2) select p.\"row\" as \"row\", n.col as col, sum(p.v * n.v) as v from p join n on p.col = n.\"row\" group by 1, 2"
add("M45_chain", NN3)(lambda s, d: (lambda x: chain([x, x, x]).df)(m(s, d, "NN")))
for _ring, _expr in (("or_and", "max(case when a.v <> 0 and b.v <> 0 then 1.0 else 0.0 end)"), ("min_plus", "min(a.v + b.v)"), ("max_times", "max(a.v * b.v)")):
    add(f"M46_{_ring}", self_product("CM").replace("sum(a.v * b.v)", _expr))(lambda s, d, r=_ring: (lambda x: multiply(x, x, semiring=r))(m(s, d, "CM")))

# ---------------------------------------------------------------- kernel tables
BB = "select cast(l_suppkey % {0} as int) as a, cast(l_partkey % {0} as int) as b, count(*) as n from lineitem group by 1, 2"


def _classes(s, d, buckets: int) -> DataFrame:
    """Pairs of density classes as the order lines' keys name them, with their number."""
    key = lambda c: (F.col(c) % buckets).cast("int")
    return wl.read_table(s, d, "lineitem").groupBy(key("l_suppkey").alias("a"), key("l_partkey").alias("b")).agg(F.count(F.lit(1)).alias("n"))


add("M51_kernel_lookup", f"select a, b, n, {KERNEL.replace('a.bucket', 'a').replace('b.bucket', 'b')} as kernel from ({BB.format(100)})")(lambda s, d: _classes(s, d, 100).withColumn("kernel", TABLE.kernel_column(F.col("a"), F.col("b"))))
add("M52_cutoffs", f"select a, cast(case when 20 * (a + 1) <= 100 then 5 else 0 end as int) as cutoff, cast(sum(n) as bigint) as n from ({BB.format(100)}) group by 1, 2")(lambda s, d: _classes(s, d, 100).groupBy("a").agg(F.sum("n").alias("n")).select("a", TABLE.cutoff_column(F.col("a")).alias("cutoff"), "n"))


def _repaired(s, d):
    rng = np.random.default_rng(1)
    t = KernelTable.measured(rng.random((4, 30, 30)))
    agrees = (t.kernel_column(F.col("a"), F.col("b")) == "SS") == (F.col("b") < t.cutoff_column(F.col("a")))
    return _classes(s, d, 30).groupBy(agrees.alias("agrees")).agg(F.sum("n").alias("n"))


add("M53_closed_table", "select true as agrees, count(*) as n from lineitem")(_repaired)

# ---------------------------------------------------------------- baselines
BASE = {
    "B1_join_aggregate": lambda x, y: sparse_path.join_aggregate(x.df, y.df),
    "B1_join_aggregate_merge": lambda x, y: sparse_path.join_aggregate(x.df, y.df, hint="merge"),
    "B1_join_aggregate_hash": lambda x, y: sparse_path.join_aggregate(x.df, y.df, hint="shuffle_hash"),
    "B2_rowwise_spgemm": lambda x, y: sparse_path.rowwise_spgemm(x.df, y.df),
    "B3_common_columns": baselines.row_spgemm_auto,
    "B4_spmm_left": lambda x, y: sparse_path.spmm(x.df, y.df, y.sized().n_rows),
    "B5_spmm_right": lambda x, y: sparse_path.spmm(x.df, y.df, x.sized().n_rows, "right"),
    "B6_block_gemm": lambda x, y: dense_path.block_gemm(x.df, y.df, CFG),
    "B7_einsum_gemm": lambda x, y: dense_path.block_gemm(x.df, y.df, CFG, "einsum"),
    "B8_coarse_partition": lambda x, y: baselines.coarse_partition(x, y, 60),
    "B10_heavy_light_self": lambda x, y: baselines.heavy_light_self(x, 20),
    "B11_big_tile": lambda x, y: baselines.big_tile(x, y, 256),
    **{f"B14_without_{a}": lambda x, y, a=a: multiply(x, y, replace(CFG, ablate=frozenset({a})), mode="auto" if a == "fallback" else "hybrid") for a in ("pairwise", "skipping", "fallback", "buckets")},
}
for _name, _f in BASE.items():
    add(_name, self_product("UH"))(lambda s, d, f=_f: (lambda x: f(x, x))(m(s, d, "UH")))
add("B7_expression_gemm", self_product("NN"))(lambda s, d: (lambda x: sparse_path.expression_gemm(x.df, x.df, 25))(m(s, d, "NN")))
add("B9_boolean_coarse", f'select "row", col, 1.0::double as v from ({self_product("UH")})')(lambda s, d: (lambda x: baselines.coarse_partition(x, x, 60, semiring="or_and"))(m(s, d, "UH")))
LOG_SQL = "(select user_id as workload, event_type as method, value + 1 as seconds from events)"  # the events read as a log of runs, 'view' as the method measured


def _log(s, d) -> DataFrame:
    return wl.read_table(s, d, "events").select(F.col("user_id").alias("workload"), F.col("event_type").alias("method"), (F.col("value") + 1).alias("seconds"))


add("B12_fastest", f"select workload, min(struct_pack(s := seconds, m := method)).m as method, min(seconds) as seconds from {LOG_SQL} where method <> 'view' group by 1")(lambda s, d: baselines.fastest(_log(s, d).where("method <> 'view'")))

# ---------------------------------------------------------------- measures
SPEED = f"select workload, min(seconds) filter (where method <> 'view') / min(seconds) filter (where method = 'view') as speedup from {LOG_SQL} group by 1"
add("C3_speedup", SPEED)(lambda s, d: measures.speedup(_log(s, d), "view"))
C4 = {"mean": "avg(speedup)", "share_faster": "count(*) filter (where speedup > 1) / count(*)", "mean_faster": "avg(speedup) filter (where speedup > 1)", "share_slower": "count(*) filter (where speedup < 1) / count(*)", "mean_slower": "avg(speedup) filter (where speedup < 1)", "share_fallback": "count(*) filter (where workload % 3 = 0) / count(*)"}
add("C4_summary", f"select {', '.join(f'round({e}, 6) as {c}' for c, e in C4.items())} from ({SPEED})")(lambda s, d: measures.summarise(measures.speedup(_log(s, d), "view").withColumn("fallback", F.col("workload") % 3 == 0)).select(*[F.round(c, 6).alias(c) for c in C4]))
STEP_SQL = "(select l_orderkey as dim, l_returnflag as step, l_quantity as seconds from lineitem)"  # the order lines read as a log of steps
add("C5_breakdown", f"select dim >= 5000 as large, step, round(100 * sum(seconds) / sum(sum(seconds)) over (partition by dim >= 5000), 6) as percent from {STEP_SQL} group by 1, 2")(lambda s, d: measures.breakdown(wl.read_table(s, d, "lineitem").selectExpr("l_orderkey as dim", "l_returnflag as step", "l_quantity as seconds")))
add("C6_memory_model", f"select 'compressed' as structure, cast(count(*) * 12 + (max(\"row\") + 2) * 8 as bigint) as bytes from ({duck('SP')}) union all select 'subrow index', cast(count(*) * 12 as bigint) from ({SUB}) union all select 'slice index', cast(count(*) * 8 + sum(n_sub) * 4 as bigint) from ({slices_sql(CFG.m_r)}) union all select 'packed buffers', {(12 + 16) * 64 * 8 + 16}")(lambda s, d: measures.memory_model(m(s, d, "SP"), CFG))
add("C7_op_counts", f"select dense_m, sparse_m, products from ({ESTIMATE}), (select cast(sum(x * y) as bigint) as products from (select col, count(*) as x from ({duck('SP')}) group by 1) join (select col, count(*) as y from ({duck('SP')}) group by 1) using (col))")(lambda s, d: measures.op_counts(*_slices(s, d, "SP"), m(s, d, "SP").df, m(s, d, "SP").df, TABLE))
add("C8_density", f'select max("row") + 1 as n_rows, max(col) + 1 as n_cols, count(*) as nnz, round(count(*) / ((max("row") + 1.0) * (max(col) + 1)), 8) as density from ({duck("CM")})')(lambda s, d: measures.density(m(s, d, "CM")))
add("C10_error", "select cast(0 as bigint) as unmatched, 0.0::double as max_abs, 0.0::double as max_rel")(lambda s, d: (lambda x: measures.error(multiply(x, x), sparse_path.join_aggregate(x.df, x.df)))(m(s, d, "UH")))
add("C12_estimator_error", f"select round(e / p, 6) as ratio from (select sum(na * nb / w::double) as e from ({PAIRS})), (select sum(x * y)::double as p from (select col, count(*) as x from ({duck('SP')}) group by 1) join (select col, count(*) as y from ({duck('SP')}) group by 1) using (col))")(lambda s, d: measures.estimator_error(*_slices(s, d, "SP"), m(s, d, "SP").df, m(s, d, "SP").df, TABLE))

# ---------------------------------------------------------------- workloads
N = 64
for _pattern, _ps in patterns.GRID.items():
    add(f"W1_pattern_{_pattern}", " union all ".join(f'select {p} as p, "row", col, v from ({patterns.pattern_sql(_pattern, p, N)})' for p in _ps))(
        lambda s, d, k=_pattern, ps=_ps: (lambda parts: parts[0] if len(parts) == 1 else __import__("functools").reduce(DataFrame.union, parts))([patterns.pattern(s, k, p, N).select(F.lit(p).alias("p"), "row", "col", "v") for p in ps])
    )
for _a, _b in ((("uniform", 10), ("block_16", 50)), (("edge", 500), ("diagonal", 100)), (("random_column", 1), ("uniform", 50)), (("diagonal", 5), ("triangular", 10)), (("gradual_row", 100), ("gradual_column", 100)), (("random_row", 20), ("square", 3000))):
    add(f"W1_product_{_a[0]}_{_b[0]}", wl.product_sql(patterns.pattern_sql(*_a, 128), patterns.pattern_sql(*_b, 128, seed=43)))(lambda s, d, a=_a, b=_b: multiply(RelMatrix(patterns.pattern(s, *a, 128), 128, 128), RelMatrix(patterns.pattern(s, *b, 128, seed=43), 128, 128)))
add("W3_double_pattern", wl.product_sql(patterns.pattern_sql("uniform", 20, 96), patterns.pattern_sql("uniform", 20, 96)))(lambda s, d: (lambda x: multiply(x, x, mode="hybrid"))(RelMatrix(patterns.pattern(s, "uniform", 20, 96), 96, 96)))
add("W6_non_square", wl.product_sql(duck("PM"), f'select l_suppkey as "row", {wl._MONTHS["duck"].format("l_shipdate", 1995)} as col, sum(l_quantity) as v from lineitem group by 1, 2'))(lambda s, d: multiply(m(s, d, "PM"), RelMatrix.of(wl.read_table(s, d, "lineitem"), "l_suppkey", wl._MONTHS["spark"].format("l_shipdate", 1995), "l_quantity")))
for _name in ("OP", "CP"):
    add(f"W7_real_{_name.lower()}", f'select count(*) as cells, sum(v) as total, max(v) as top from ({self_product(_name)})')(lambda s, d, n=_name: (lambda x: multiply(x, x).agg(F.count(F.lit(1)).alias("cells"), F.sum("v").alias("total"), F.max("v").alias("top")))(m(s, d, n)))
WORK = {"W10_product": "true", "W11_value_filter": "v >= 60", "W12_band_filter": 'abs(20 * "row" - col) <= 200', "W13_hash_rows": wl.PORTABLE_HASH["duck"].format('"row"') + " = 0"}
for _name, _where in WORK.items():
    add(_name, wl.product_sql(wl.filtered("SP", _where, "duck"), wl.filtered("SP", _where, "duck")))(lambda s, d, w=_where: (lambda x: multiply(x, x))(m(s, d, "SP").where(w.replace('"', "`").replace("//", "div"))))
add("W14_two_hop", wl.product_sql(duck("PL"), duck("PL")).replace("sum(a.v * b.v)", "max(case when a.v <> 0 and b.v <> 0 then 1.0 else 0.0 end)"))(lambda s, d: baselines.boolean_product(m(s, d, "PL"), m(s, d, "PL")))
COP = "select a.l_partkey as \"row\", b.l_partkey as col, 1.0::double as v from (select distinct l_orderkey, l_partkey from lineitem) a join (select distinct l_orderkey, l_partkey from lineitem) b on a.l_orderkey = b.l_orderkey and a.l_partkey <> b.l_partkey group by 1, 2"


def triangles(g: RelMatrix) -> DataFrame:
    """Triangles of an undirected graph: closed two-step walks over edges, each counted six times."""
    walks = multiply(g, g, mode="spgemm")
    return walks.join(g.df.select("row", "col"), ["row", "col"], "left_semi").agg((F.coalesce(F.sum("v"), F.lit(0.0)) / 6).cast("long").alias("triangles"))


def co_purchase(s, d) -> RelMatrix:
    e = wl.read_table(s, d, "lineitem").select("l_orderkey", "l_partkey").distinct()
    pairs = e.join(e.withColumnRenamed("l_partkey", "q"), "l_orderkey").where("l_partkey <> q").select(F.col("l_partkey").alias("row"), F.col("q").alias("col"), F.lit(1.0).alias("v")).distinct()
    return RelMatrix(pairs)


add("W14_triangles", f'with g as ({COP}) select cast(count(*) // 6 as bigint) as triangles from g a join g b on a.col = b."row" join g c on b.col = c."row" and c.col = a."row"')(lambda s, d: triangles(co_purchase(s, d)))
add("W14_shortest_two_step", f"with n as ({duck('NN')}) select a.\"row\" as \"row\", b.col as col, min(a.v + b.v) as v from n a join n b on a.col = b.\"row\" group by 1, 2")(lambda s, d: (lambda x: multiply(x, x, form="AB", semiring="min_plus"))(m(s, d, "NN")))
add("W14_closed_walks", f"select sum(v) as trace from ({NN3}) where \"row\" = col")(lambda s, d: (lambda x: chain([x, x, x]).df.where("row = col").agg(F.sum("v").alias("trace")))(m(s, d, "NN")))


def jacobi(a: RelMatrix, b: DataFrame, x: DataFrame) -> DataFrame:
    """One Jacobi step: (b - R x) / diag, with R the off-diagonal part; b and x are (row, v)."""
    r = RelMatrix(a.df.where("row <> col"))
    rx = multiply(r, RelMatrix(x.select(F.lit(0).cast("long").alias("row"), F.col("row").alias("col"), "v")), mode="spgemm").select("row", F.col("v").alias("rx"))
    diag = a.df.where("row = col").select("row", F.col("v").alias("dg"))
    return b.join(diag, "row").join(rx, "row", "left").select("row", ((F.col("v") - F.coalesce("rx", F.lit(0.0))) / F.col("dg")).alias("v"))


add("W14_jacobi_step", f'with n as ({duck("NN")}) select d."row" as "row", round((1.0 - coalesce(r.rx, 0)) / d.v, 9) as v from (select * from n where "row" = col) d left join (select "row", sum(v) as rx from n where "row" <> col group by 1) r on d."row" = r."row"')(lambda s, d: (lambda a: jacobi(a, a.df.select("row").distinct().withColumn("v", F.lit(1.0)), a.df.select(F.col("col").alias("row")).distinct().withColumn("v", F.lit(1.0))).select("row", F.round("v", 9).alias("v")))(m(s, d, "NN")))
WEIGHTS = "select cast(i // 8 as bigint) as \"row\", cast(i % 8 as bigint) as col, cast((i * 7) % 11 - 5 as double) as v from range(512) t(i)"
add("W14_layer", f'select a."row" as "row", b.col as col, greatest(sum(a.v * b.v), 0) as v from ({duck("EM")}) a join ({WEIGHTS}) b on a.col = b."row" group by 1, 2')(lambda s, d: multiply(m(s, d, "EM"), RelMatrix(s.range(512).selectExpr("id div 8 as row", "id % 8 as col", "cast((id * 7) % 11 - 5 as double) as v")), form="AB").withColumn("v", F.greatest("v", F.lit(0.0))))
add("W14_banded_attention", f'select * from ({self_product("EM")}) where abs("row" - col) <= 16')(lambda s, d: (lambda x: multiply(x, x).where("abs(row - col) <= 16"))(m(s, d, "EM")))
SEG = "select o_custkey as \"row\", l_partkey as col, sum(l_quantity) as v from lineitem join orders on l_orderkey = o_orderkey join customer on o_custkey = c_custkey where c_mktsegment = 'BUILDING' group by 1, 2"


def _segment(s, d, segment: str) -> RelMatrix:
    wl.views(s, d, ["lineitem", "orders", "customer"])
    return RelMatrix(s.sql(segment.replace('"', "`")))


add("W17_pipeline", f"with a as ({SEG}), g as ({wl.product_sql('select * from a', 'select * from a')}) select g.\"row\" as \"row\", a.col as col, sum(g.v * a.v) as v from g join a on g.col = a.\"row\" group by 1, 2")(lambda s, d: (lambda x: multiply(RelMatrix(kept(multiply(x, x), "product")), x, form="AB"))(_segment(s, d, SEG)))

# ---------------------------------------------------------------- in-query products
Q1 = "select a.`row` as i, b.`row` as j, sum(a.v * b.v) as v from sp a join sp b on a.col = b.col {} group by a.`row`, b.`row`"


def _sp_view(s, d):
    m(s, d, "SP").df.createOrReplaceTempView("sp")


def _query(s, d, where="", **options):
    _sp_view(s, d)
    return rewrite.sql(s, Q1.format(where), **options)


AS_IJ = 'select "row" as i, col as j, v from ({})'
add("R1_rewritten_sql", AS_IJ.format(self_product("SP")))(_query)
add("R1_rewritten_filter", AS_IJ.format(wl.product_sql(*[wl.filtered("SP", "v >= 60", "duck")] * 2)))(lambda s, d: _query(s, d, "where a.v >= 60 and b.v >= 60"))


def _fired(s, d):
    _sp_view(s, d)
    texts = {"product": Q1.format(""), "outer": Q1.format("").replace("join", "left join"), "residual": Q1.format("where a.v < b.v"), "count": Q1.format("").replace("sum(a.v * b.v)", "count(*)")}
    return s.createDataFrame([(k, rewrite.rewrite(s.sql(t))[1]) for k, t in texts.items()], "query string, rewritten boolean")


add("R2_guards", "select * from (values ('product', true), ('outer', false), ('residual', false), ('count', false)) r(query, rewritten)")(_fired)
LI = ("l_partkey", "l_partkey")


def _count_pairs(s, d):
    e = wl.read_table(s, d, "lineitem").select("l_suppkey", "l_partkey").distinct()
    return rewrite.product_query(e, e, LI, ("l_suppkey", "l_suppkey"), (F.lit(1.0), F.lit(1.0)), names=("i", "j", "n"))


PAIR = "select a.l_suppkey as i, b.l_suppkey as j, {} from (select distinct l_suppkey, l_partkey from lineitem) a join (select distinct l_suppkey, l_partkey from lineitem) b on a.l_partkey = b.l_partkey group by 1, 2"
add("R3_count_pairs", PAIR.format("cast(count(*) as double) as n"))(_count_pairs)
add("R3_join_project", PAIR.format("1.0::double as n"))(lambda s, d: (lambda e: rewrite.product_query(e, e, LI, ("l_suppkey", "l_suppkey"), (F.lit(1.0), F.lit(1.0)), names=("i", "j", "n"), semiring="or_and"))(wl.read_table(s, d, "lineitem").select("l_suppkey", "l_partkey").distinct()))
add("R4_cost_gate", AS_IJ.format(self_product("UH")))(lambda s, d: (lambda x: rewrite.product_query(x, x, ("col", "col"), ("row", "row"), ("v", "v"), names=("i", "j", "v"), min_products=10**12))(m(s, d, "UH").df))
add("R5_result_filter", f'select "row", col, v from ({self_product("SP")}) where "row" < 20 and col >= 50')(lambda s, d: (lambda x: multiply(*rewrite.push_result_filter(x, x, "row < 20", "col >= 50")))(m(s, d, "SP")))
for _engine in ("spgemm", "gemm"):
    add(f"B13_sql_with_{_engine}", AS_IJ.format(self_product("SP")))(lambda s, d, e=_engine: _query(s, d, mode=e))
add("O30_bucket_prefix_join", SS_ONLY.format("", ""))(lambda s, d: sparse_path.sparse_route(_cells(s, d, CFG.m_r), _cells(s, d, CFG.n_r), TABLE))
add("O35_salted_join", self_product("CM"))(lambda s, d: sparse_path.salted_join_aggregate(m(s, d, "CM").df, m(s, d, "CM").df))
add("O54_bucket_histogram", f"select strip, bucket, count(*) as slices, cast(sum(nnz) as bigint) as nnz from ({slices_sql(CFG.m_r)}) group by 1, 2")(lambda s, d: layout.histogram(_slices(s, d, "SP")[0]).select("strip", "bucket", "slices", "nnz"))
add("O67_two_level_rank", f'select "row", strip, nnz, rank from ({RANKED})')(lambda s, d: layout.banded_rank(layout.subrows(m(s, d, "SP").df, K).select("row", "strip", "nnz"), ["strip"], "row", 16))
