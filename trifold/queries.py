"""The registered queries of the engine and SQL with the same results."""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import workloads
from .functions.vectors import cosine, dot, hour_index, vec_add, vec_get, vec_scale, weight_map, words
from .operators import als, discovery, linear, small, surrounding
from .operators.mttkrp import mttkrp, mttkrp_n, store_blocks
from .plans import costs
from .schema import MODES, long_rows, permute_modes, seed_entry, seed_factor, seed_factors, touched, wide
from .scratch import Scratch, release
from .sources import tensors
from .sources.io import read_stream_events
from .streaming import events as streams

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}


def query(name: str, sql: str | None = None):
    def add(f):
        QUERIES[name] = f
        if sql is not None:
            ORACLES[name] = sql
        return f

    return add


# ---- SQL pieces

MONTH = "CAST((year({0}) - 1995) * 12 + month({0}) - 1 AS BIGINT)"
HOUR = "CAST(date_diff('day', DATE '2024-01-01', CAST(ts AS DATE)) * 24 + hour(ts) AS BIGINT)"
TRADE = "lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN supplier ON l_suppkey = s_suppkey"
TYPES = "(SELECT event_type AS label, dense_rank() OVER (ORDER BY event_type) - 1 AS id FROM (SELECT DISTINCT event_type FROM events))"
WORDS = r"list_filter(string_split_regex(lower(text), '[^\p{L}\p{N}]+'), lambda w: w <> '')"
P = 2147483647

TENSOR_SQL = {
    "sales_psm": f"SELECT l_partkey AS i, l_suppkey AS j, {MONTH.format('l_shipdate')} AS k, sum(l_quantity) AS v FROM lineitem GROUP BY ALL",
    "sales_cps": "SELECT o_custkey AS i, l_partkey AS j, l_suppkey AS k, sum(l_quantity) AS v FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY ALL",
    "trade_nnm": f"SELECT CAST(c_nationkey AS BIGINT) AS i, CAST(s_nationkey AS BIGINT) AS j, {MONTH.format('o_orderdate')} AS k, sum(l_quantity) AS v FROM {TRADE} GROUP BY ALL",
    "events_uth": f"SELECT user_id AS i, CAST(t.id AS BIGINT) AS j, {HOUR} AS k, CAST(count(*) AS DOUBLE) AS v FROM events JOIN {TYPES} t ON event_type = label GROUP BY ALL",
    "events_utp": f"SELECT user_id AS i, CAST(t.id AS BIGINT) AS j, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k, CAST(count(*) AS DOUBLE) AS v FROM events JOIN {TYPES} t ON event_type = label GROUP BY ALL",
    "random_cube": f"""SELECT i, j, k, sum(l_quantity) AS v FROM (SELECT
        (((l_orderkey*7919 + l_partkey*104729 + l_suppkey*31 + l_linenumber*17 + 13) % {P}) * 48271 % {P}) % 1000000 AS i,
        (((l_orderkey*15485863 + l_partkey*7919 + l_suppkey*1299709 + l_linenumber*101 + 17) % {P}) * 69621 % {P}) % 1000000 AS j,
        (((l_orderkey*179424673 % {P} + l_partkey*32452843 + l_suppkey*49979687 + l_linenumber*103 + 19) % {P}) * 16807 % {P}) % 1000000 AS k,
        l_quantity FROM lineitem) GROUP BY ALL""",
    "planted_blocks": "SELECT CAST(a.n_nationkey AS BIGINT) AS i, CAST(b.n_nationkey AS BIGINT) AS j, CAST(c.n_nationkey AS BIGINT) AS k, CAST(a.n_regionkey + 1 AS DOUBLE) AS v FROM nation a JOIN nation b USING (n_regionkey) JOIN nation c USING (n_regionkey)",
}


def _planted_sql() -> str:
    steps = {"i": ((2, 0), (3, 1), (1, 2)), "j": ((3, 1), (1, 0), (5, 4)), "k": ((1, 2), (5, 3), (2, 0))}
    g = lambda c, r: f"(({c} * {steps[c][r][0]} + {steps[c][r][1]} + {c} * {c} * {r + 1}) % 7 - 3)"
    value = " + ".join(f"{g('i', r)} * {g('j', r)} * {g('k', r)}" for r in range(3))
    return f"SELECT i, j, k, CAST({value} AS DOUBLE) AS v FROM (SELECT CAST(n_nationkey AS BIGINT) AS i FROM nation), (SELECT CAST(n_nationkey AS BIGINT) AS j FROM nation), (SELECT CAST(n_nationkey AS BIGINT) AS k FROM nation) WHERE {value} <> 0"


TENSOR_SQL["planted_lowrank"] = _planted_sql()

TENSORS: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "sales_psm": tensors.sales_psm,
    "sales_cps": tensors.sales_cps,
    "trade_nnm": tensors.trade_nnm,
    "events_uth": tensors.events_uth,
    "events_utp": tensors.events_utp,
    "random_cube": lambda s, d: tensors.random_cube(s, d, 1_000_000),
    "planted_lowrank": tensors.planted_lowrank,
    "planted_blocks": tensors.planted_blocks,
}


def label_tensor_sql(cells: str, a: str, b: str, c: str) -> str:
    """Cells by label (a, b, c, v) to ids in binary order of the labels."""
    ids = lambda x: f"(SELECT {x} AS label, dense_rank() OVER (ORDER BY {x}) - 1 AS id FROM (SELECT DISTINCT {x} FROM cells))"
    return f"WITH cells AS ({cells}) SELECT CAST(x.id AS BIGINT) AS i, CAST(y.id AS BIGINT) AS j, CAST(z.id AS BIGINT) AS k, v FROM cells JOIN {ids(a)} x ON cells.{a} = x.label JOIN {ids(b)} y ON cells.{b} = y.label JOIN {ids(c)} z ON cells.{c} = z.label"


TRIPLES = f"SELECT a, c, b, CAST(count(*) AS DOUBLE) AS v FROM (SELECT w[n] AS a, w[n + 1] AS b, w[n + 2] AS c FROM (SELECT w, unnest(generate_series(1, len(w) - 2)) AS n FROM (SELECT {WORDS} AS w FROM documents) WHERE len(w) >= 3)) GROUP BY ALL"
ANCHORS = """SELECT host, href, lower(anchor) AS anchor, CAST(count(*) AS DOUBLE) AS v FROM (SELECT regexp_extract(url, '^https?://([^/]+)', 1) AS host,
    unnest(regexp_extract_all(html, '<a [^>]*href="([^"]*)"[^>]*>([^<]*)</a>', 1)) AS href, unnest(regexp_extract_all(html, '<a [^>]*href="([^"]*)"[^>]*>([^<]*)</a>', 2)) AS anchor FROM pages) GROUP BY ALL"""
SRC_WORDS = f"SELECT source, lang, word, CAST(count(*) AS DOUBLE) AS v FROM (SELECT source, lang, unnest({WORDS}) AS word FROM documents) GROUP BY ALL"
CONV_WORDS = f"SELECT printf('%019d', conv_id) AS conv, role, word, CAST(count(*) AS DOUBLE) AS v FROM (SELECT conv_id, role, unnest({WORDS}) AS word FROM conversations) GROUP BY ALL"
LABEL_SQL = {
    "text_triples": label_tensor_sql(TRIPLES, "a", "c", "b"),
    "web_anchor": label_tensor_sql(ANCHORS, "host", "href", "anchor"),
    "src_lang_word": label_tensor_sql(SRC_WORDS, "source", "lang", "word"),
    "conv_role_word": label_tensor_sql(CONV_WORDS, "conv", "role", "word"),
}
LABEL_TENSORS = {"text_triples": tensors.text_triples, "web_anchor": tensors.web_anchor, "src_lang_word": tensors.src_lang_word, "conv_role_word": tensors.conv_role_word}


def seed_sql(idx: str, mode: int, r: int) -> str:
    t = f"(({idx} + {11 * mode}) % 13)"
    return f"(({t} * {t} * {r + 1} + {t} * {r + 2} + {5 * r + 1}) % 13 - 6)"


def others(mode: int) -> tuple[int, int]:
    a, b = [m for m in (1, 2, 3) if m != mode]
    return a, b


def product_sql(tensor: str, mode: int, rank: int) -> str:
    """The product for seeded factors, a column a component."""
    a, b = others(mode)
    sums = ", ".join(f"sum(v * {seed_sql(MODES[a - 1], a, r)} * {seed_sql(MODES[b - 1], b, r)}) + 0.0 AS x{r}" for r in range(rank))
    return f"WITH t AS ({tensor}) SELECT {MODES[mode - 1]} AS idx, {sums} FROM t GROUP BY 1"


def shown(f: DataFrame, rank: int, digits: int | None = None) -> DataFrame:
    """A factor with a column a component, without negative zeros."""
    cell = lambda r: (F.get("f", r) if digits is None else F.round(F.get("f", r), digits)) + F.lit(0.0)
    return f.select("idx", *[cell(r).alias(f"x{r}") for r in range(rank)])


# ---- tensors and profiles

for _name, _make in TENSORS.items():
    query(f"build_{_name}", TENSOR_SQL[_name])(lambda s, d, f=_make: f(s, d))
for _name, _make2 in LABEL_TENSORS.items():
    query(f"build_{_name}", LABEL_SQL[_name])(lambda s, d, f=_make2: f(s, d)[0])
query("build_text_triples_ge3", f"SELECT * FROM ({LABEL_SQL['text_triples']}) WHERE v >= 3")(lambda s, d: linear.threshold(tensors.text_triples(s, d)[0], 3))
query("dictionary_web_anchor", f"WITH cells AS ({ANCHORS}) SELECT 1 AS mode, CAST(dense_rank() OVER (ORDER BY host) - 1 AS BIGINT) AS id, host AS label FROM (SELECT DISTINCT host FROM cells) UNION ALL SELECT 2, dense_rank() OVER (ORDER BY href) - 1, href FROM (SELECT DISTINCT href FROM cells) UNION ALL SELECT 3, dense_rank() OVER (ORDER BY anchor) - 1, anchor FROM (SELECT DISTINCT anchor FROM cells)")(lambda s, d: tensors.web_anchor(s, d)[1])
query("build_trade_4way", f"SELECT CAST(c_nationkey AS BIGINT) AS i, CAST(s_nationkey AS BIGINT) AS j, CAST(b.id AS BIGINT) AS k, CAST(year(o_orderdate) - 1995 AS BIGINT) AS l, sum(l_quantity) AS v FROM {TRADE} JOIN part ON l_partkey = p_partkey JOIN (SELECT p_brand AS label, dense_rank() OVER (ORDER BY p_brand) - 1 AS id FROM (SELECT DISTINCT p_brand FROM part)) b ON p_brand = b.label GROUP BY ALL")(tensors.trade_4way)
query("build_random_cube_exact_nnz", f"SELECT * FROM ({TENSOR_SQL['random_cube']}) ORDER BY (i * 31 + j * 17 + k) % 1000003, i, j, k LIMIT 5000")(lambda s, d: tensors.random_cube(s, d, 1_000_000, 5000))


def profile_sql(tensor: str, name: str) -> str:
    dims = ", ".join(f"(SELECT count(DISTINCT {m}) FROM t) AS dim_{m}" for m in MODES)
    degs = ", ".join(f"(SELECT max(c) FROM (SELECT count(*) AS c FROM t GROUP BY {m})) AS max_deg_{m}" for m in MODES)
    return f"WITH t AS ({tensor}), p AS (SELECT '{name}' AS tensor, (SELECT count(*) FROM t) AS nnz, {dims}, {degs}) SELECT *, nnz / (CAST(dim_i AS DOUBLE) * dim_j * dim_k) AS density FROM p"


ALL_SQL = TENSOR_SQL | LABEL_SQL
for _name in ("sales_psm", "sales_cps", "trade_nnm", "events_uth", "events_utp", "random_cube", "planted_lowrank", "planted_blocks"):
    query(f"profile_{_name}", profile_sql(TENSOR_SQL[_name], _name))(lambda s, d, n=_name: tensors.tensor_profile(Scratch(s, n).put(TENSORS[n](s, d), "x"), n))
for _name in LABEL_TENSORS:
    query(f"profile_{_name}", profile_sql(LABEL_SQL[_name], _name))(lambda s, d, n=_name: tensors.tensor_profile(Scratch(s, n).put(LABEL_TENSORS[n](s, d)[0], "x"), n))
query("fibers_sales_psm", f"WITH t AS ({TENSOR_SQL['sales_psm']}) SELECT count(*) AS fibers, CAST(sum(d) AS BIGINT) AS nnz FROM (SELECT count(*) AS d FROM t GROUP BY i, j)")(lambda s, d: tensors.fibers(tensors.sales_psm(s, d)))
query("degree_sketch_sales_psm")(lambda s, d: tensors.degree_sketch(tensors.sales_psm(s, d), "i"))
query(
    "explosion_report",
    f"WITH p AS ({profile_sql(LABEL_SQL['text_triples'], 'text_triples')}) SELECT tensor, CAST(dim_j AS DOUBLE) * dim_k AS product_rows, (CAST(dim_j AS DOUBLE) * dim_k * 10 + nnz) * 8 AS naive_bytes, greatest(CAST(dim_j AS DOUBLE) + nnz, CAST(dim_k AS DOUBLE) + nnz) * 8 AS decoupled_bytes FROM p",
)(lambda s, d: workloads.explosion(Scratch(s, "triples").put(tensors.text_triples(s, d)[0], "x"), "text_triples", 10))
query(
    "threshold_sweep",
    f"WITH t AS ({TRIPLES}) " + " UNION ALL ".join(f"SELECT {n} AS least, count(*) AS nnz, count(DISTINCT a) AS dim_i, count(DISTINCT c) AS dim_j, count(DISTINCT b) AS dim_k FROM t WHERE v >= {n}" for n in (1, 2, 3, 5, 10)),
)(lambda s, d: workloads.threshold_sweep(tensors.text_cells(s, d)))
T_NNM, T_PSM = TENSOR_SQL["trade_nnm"], TENSOR_SQL["sales_psm"]
for _kind in ("cube", "rollup"):
    query(f"slice_totals_{_kind}", f"WITH t AS ({T_NNM}) SELECT i, j, sum(v) AS v, CAST(grouping_id(i, j) AS BIGINT) AS level FROM t GROUP BY {_kind}(i, j)")(
        lambda s, d, kind=_kind: getattr(tensors.trade_nnm(s, d), kind)("i", "j").agg(F.sum("v").alias("v"), F.grouping_id().cast("bigint").alias("level"))
    )


def _grouping_sets(s: SparkSession, d: str) -> DataFrame:
    x = tensors.trade_nnm(s, d)
    return x.groupingSets([["i"], ["j"], ["k"], []], "i", "j", "k").agg(F.sum("v").alias("v"))


query("slice_totals_grouping_sets", f"WITH t AS ({T_NNM}) SELECT i, j, k, sum(v) AS v FROM t GROUP BY GROUPING SETS ((i), (j), (k), ())")(_grouping_sets)

# ---- algebra

for _m in (1, 2, 3):
    _a, _b = others(_m)
    _size = {1: 25, 2: 25, 3: 80}[_a]
    query(f"matricize_mode{_m}", f"WITH t AS ({T_NNM}) SELECT {MODES[_m - 1]} AS row, {MODES[_a - 1]} + {MODES[_b - 1]} * {_size} AS col, v FROM t")(lambda s, d, m=_m: linear.matricize(tensors.trade_nnm(s, d), m, (25, 25, 80)))
query("fold_back", T_NNM)(lambda s, d: linear.fold(linear.matricize(tensors.trade_nnm(s, d), 2, (25, 25, 80)), 2, (25, 25, 80)))


def _nations(s: SparkSession, d: str) -> DataFrame:
    return tensors.table(s, d, "nation").select(F.col("n_nationkey").cast("bigint").alias("idx"), (F.col("n_regionkey") + 1.0).alias("x"))


NV = "(SELECT CAST(n_nationkey AS BIGINT) AS idx, n_regionkey + 1.0::DOUBLE AS x FROM nation)"
query("outer_three", f"SELECT a.idx AS i, b.idx AS j, c.idx AS k, a.x * b.x * c.x AS v FROM {NV} a, {NV} b, {NV} c")(lambda s, d: linear.outer(*[_nations(s, d)] * 3))
query("outer_two", f"SELECT a.idx AS i, b.idx AS j, a.x * b.x AS v FROM {NV} a, {NV} b")(lambda s, d: linear.outer(*[_nations(s, d)] * 2))
MONTHS = f"SELECT i AS row, j AS col, sum(v) AS v FROM ({T_NNM}) WHERE k < 2 GROUP BY ALL"


def _two_months(s: SparkSession, d: str) -> DataFrame:
    x = linear.slice_of(tensors.trade_nnm(s, d), k=(0, 1))
    return linear.mode_sum(x, ["i", "j"]).select(F.col("i").alias("row"), F.col("j").alias("col"), "v")


def _regions(s: SparkSession, d: str) -> DataFrame:
    return tensors.table(s, d, "region").select(F.col("r_regionkey").cast("bigint").alias("row"), F.lit(0).cast("bigint").alias("col"), (F.col("r_regionkey") + 2.0).alias("v"))


query("kron_small", f"WITH m AS ({MONTHS}) SELECT m.row * 5 + r_regionkey AS row, m.col AS col, m.v * (r_regionkey + 2) AS v FROM m, region")(lambda s, d: linear.kron(_two_months(s, d), _regions(s, d), (5, 1)))


def _seeded(s: SparkSession, d: str, table: str, column: str, mode: int, rank: int) -> DataFrame:
    return seed_factor(tensors.table(s, d, table).select(F.col(column).cast("bigint").alias("idx")), mode, rank)


query("khatri_rao_small", f"SELECT CAST(c.n_nationkey AS BIGINT) * 5 + b.r_regionkey AS idx, " + ", ".join(f"CAST({seed_sql('c.n_nationkey', 3, r)} * {seed_sql('b.r_regionkey', 2, r)} AS DOUBLE) AS x{r}" for r in range(3)) + " FROM nation c, region b")(
    lambda s, d: shown(linear.khatri_rao_rows(_seeded(s, d, "nation", "n_nationkey", 3, 3), _seeded(s, d, "region", "r_regionkey", 2, 3), 5), 3)
)
query("hadamard", f"WITH t AS ({T_NNM}), p AS ({TENSOR_SQL['planted_lowrank']}) SELECT t.i, t.j, t.k, t.v * p.v AS v FROM t JOIN p USING (i, j, k)")(lambda s, d: linear.hadamard(tensors.trade_nnm(s, d), tensors.planted_lowrank(s, d)))
query("matmul", f"WITH m AS ({MONTHS}) SELECT a.row, b.row AS col, sum(a.v * b.v) AS v FROM m a JOIN m b ON a.col = b.col GROUP BY ALL")(lambda s, d: linear.matmul(_two_months(s, d), linear.transpose(_two_months(s, d))))
query("transpose", f"SELECT col AS row, row AS col, v FROM ({MONTHS})")(lambda s, d: linear.transpose(_two_months(s, d)))
query("fro_norm", f"SELECT sqrt(sum(v * v)) AS norm FROM ({T_PSM})")(lambda s, d: linear.fro_norm(tensors.sales_psm(s, d)))
query("nnz", f"SELECT count(*) AS nnz FROM ({T_PSM})")(lambda s, d: tensors.sales_psm(s, d).agg(F.count("*").alias("nnz")))
query("support", f"SELECT i, j, k, 1.0::DOUBLE AS v FROM ({T_PSM})")(lambda s, d: linear.support(tensors.sales_psm(s, d)))
query("inner_product", f"WITH t AS ({T_NNM}), p AS ({TENSOR_SQL['planted_lowrank']}) SELECT sum(t.v * p.v) AS product FROM t JOIN p USING (i, j, k)")(lambda s, d: linear.inner_product(tensors.trade_nnm(s, d), tensors.planted_lowrank(s, d)))
query("tensor_add", f"SELECT i, j, k, sum(v) AS v FROM (SELECT * FROM ({T_NNM}) UNION ALL SELECT i, j, k, 2 * v FROM ({TENSOR_SQL['planted_lowrank']})) GROUP BY ALL HAVING sum(v) <> 0")(lambda s, d: linear.add(tensors.trade_nnm(s, d), tensors.planted_lowrank(s, d), 2.0))
query("tensor_subtract", f"SELECT i, j, k, sum(v) AS v FROM (SELECT * FROM ({T_NNM}) UNION ALL SELECT i, j, k, -v FROM ({TENSOR_SQL['planted_lowrank']})) GROUP BY ALL HAVING sum(v) <> 0")(lambda s, d: linear.add(tensors.trade_nnm(s, d), tensors.planted_lowrank(s, d), -1.0))
query("tensor_scale", f"SELECT i, j, k, v * 3 AS v FROM ({T_NNM})")(lambda s, d: linear.scale(tensors.trade_nnm(s, d), 3.0))
query("permute_modes", f"SELECT k AS i, i AS j, j AS k, v FROM ({T_NNM})")(lambda s, d: permute_modes(tensors.trade_nnm(s, d), (3, 1, 2)))
query("mode_sum_one", f"SELECT i, k, sum(v) AS v FROM ({T_PSM}) GROUP BY ALL")(lambda s, d: linear.mode_sum(tensors.sales_psm(s, d), ["i", "k"]))
query("mode_sum_two", f"SELECT k, sum(v) AS v FROM ({T_PSM}) GROUP BY ALL")(lambda s, d: linear.mode_sum(tensors.sales_psm(s, d), ["k"]))
query("slice_ranges", f"SELECT * FROM ({T_PSM}) WHERE k BETWEEN 10 AND 20 AND j IN (1, 3, 5)")(lambda s, d: linear.slice_of(tensors.sales_psm(s, d), k=(10, 20), j=[1, 3, 5]))
query("threshold_at_least", f"SELECT * FROM ({T_PSM}) WHERE v >= 50")(lambda s, d: linear.threshold(tensors.sales_psm(s, d), 50))
query("threshold_above", f"SELECT * FROM ({T_PSM}) WHERE v > 50")(lambda s, d: linear.threshold(tensors.sales_psm(s, d), 50, strict=True))


def fitted_sql(rank: int, weights: list[float], i="i", j="j", k="k") -> str:
    return " + ".join(f"{w} * {seed_sql(i, 1, r)} * {seed_sql(j, 2, r)} * {seed_sql(k, 3, r)}" for r, w in enumerate(weights[:rank]))


W3 = [2.0, 0.5, 1.0]
query("reconstruct_cells", f"SELECT i, j, k, v, ({fitted_sql(3, W3)}) + 0.0 AS fitted FROM ({T_NNM})")(
    lambda s, d: (lambda x: linear.reconstruct(x, seed_factors(x, 3), W3).withColumn("fitted", F.col("fitted") + 0.0))(tensors.trade_nnm(s, d))
)
query("pinv_2x2", "SELECT n_nationkey AS n, round((n_nationkey + 4) / ((n_nationkey + 2) * (n_nationkey + 4) - 1.0::DOUBLE), 9) AS a, round(-1 / ((n_nationkey + 2) * (n_nationkey + 4) - 1.0::DOUBLE), 9) AS b FROM nation")(
    lambda s, d: (lambda n: n.select("n", *[F.round(c, 9).alias(x) for x, c in zip("ab", linear.pinv_2x2(F.col("n") + F.lit(2.0), F.lit(1.0), F.col("n") + F.lit(4.0)), strict=False)]))(tensors.table(s, d, "nation").select(F.col("n_nationkey").alias("n")))
)

# ---- the product, all strategies

R = 3


def _product(tensor: str, mode: int, strategy: str, rank: int = R, **options) -> Callable[[SparkSession, str], DataFrame]:
    def run(s: SparkSession, d: str) -> DataFrame:
        x = TENSORS[tensor](s, d) if tensor in TENSORS else LABEL_TENSORS[tensor](s, d)[0]
        if strategy in ("auto", "naive", "grid", "per_column", "broadcast"):
            x = Scratch(s, tensor).put(x, "x")  # read more than once
        return shown(mttkrp(x, mode, seed_factors(x, rank), rank, strategy, **options), rank)

    return run


for _s in ("naive", "decoupled", "per_column", "chained", "broadcast", "fiber", "grid", "arrays", "auto"):
    query(f"mttkrp_{_s}_m1_trade", product_sql(T_NNM, 1, R))(_product("trade_nnm", 1, _s))
    query(f"mttkrp_{_s}_m1_sales", product_sql(T_PSM, 1, R))(_product("sales_psm", 1, _s))
for _hint in ("merge", "shuffle_hash"):
    query(f"mttkrp_{_hint}_joins", product_sql(T_PSM, 1, R))(_product("sales_psm", 1, "chained", hint=_hint))


def _stored_grid(s: SparkSession, d: str) -> DataFrame:
    """All three modes over blocks that are stored once."""
    x = Scratch(s, "sales").put(tensors.sales_psm(s, d), "x")
    blocks, factors, out = store_blocks(x, 2), seed_factors(x, R), None
    for m in (1, 2, 3):
        one = shown(mttkrp(x, m, factors, R, "grid", blocks=blocks), R).select(F.lit(m).alias("mode"), "*")
        out = one if out is None else out.unionByName(one)
    return out


query("mttkrp_stored_grid", " UNION ALL ".join(f"SELECT {m} AS mode, * FROM ({product_sql(T_PSM, m, R)})" for m in (1, 2, 3)))(_stored_grid)
for _m in (1, 2, 3):
    query(f"mttkrp_grid_m{_m}_text_triples", product_sql(ALL_SQL["text_triples"], _m, R))(_product("text_triples", _m, "grid"))
query("mttkrp_decoupled_by_i", product_sql(T_PSM, 1, R))(_product("sales_psm", 1, "decoupled", combine_key="i"))
for _t in ("sales_psm", "sales_cps", "text_triples"):
    for _m in (1, 2, 3):
        query(f"mttkrp_chained_m{_m}_{_t}", product_sql(ALL_SQL[_t], _m, R))(_product(_t, _m, "chained"))
query("mttkrp_random_cube", product_sql(TENSOR_SQL["random_cube"], 1, R))(_product("random_cube", 1, "chained"))


def _four(s: SparkSession, d: str) -> DataFrame:
    x = Scratch(s, "trade4").put(tensors.trade_4way(s, d), "x")
    factors = {m: seed_factor(x.select(F.col(m).alias("idx")).distinct(), n, R) for n, m in enumerate("ijkl", 1)}
    return shown(mttkrp_n(x, list("ijkl"), "i", factors, R), R)


query("mttkrp_4way", f"WITH t AS ({ORACLES['build_trade_4way']}) SELECT i AS idx, " + ", ".join(f"sum(v * {seed_sql('j', 2, r)} * {seed_sql('k', 3, r)} * {seed_sql('l', 4, r)}) + 0.0 AS x{r}" for r in range(R)) + " FROM t GROUP BY 1")(_four)


def _two_modes(s: SparkSession, d: str) -> DataFrame:
    x = tensors.sales_psm(s, d).groupBy("i", "j").agg(F.sum("v").alias("v"))
    return shown(mttkrp_n(x, ["i", "j"], "i", {"j": seed_factor(touched(x.withColumn("k", F.lit(0)), 2), 2, R)}, R), R)


query("mttkrp_2way", f"SELECT i AS idx, " + ", ".join(f"sum(v * {seed_sql('j', 2, r)}) + 0.0 AS x{r}" for r in range(R)) + f" FROM ({T_PSM}) GROUP BY 1")(_two_modes)

# ---- Gram matrices and the last step


def gram_sql(table: str, column: str, mode: int, rank: int) -> str:
    cells = " UNION ALL ".join(f"SELECT {p} AS p, {q} AS q, CAST(sum({seed_sql('x', mode, p)} * {seed_sql('x', mode, q)}) AS DOUBLE) AS g FROM f" for p in range(rank) for q in range(p, rank))
    return f"WITH f AS (SELECT {column} AS x FROM {table}) {cells}"


for _how in ("row_outer", "row_outer_arrow", "row_outer_uncombined", "column_join"):
    query(f"gram_{_how}", gram_sql("part", "p_partkey", 1, 4))(lambda s, d, how=_how: small.gram_rows(_seeded(s, d, "part", "p_partkey", 1, 4), 4, how))
_G1, _G2 = gram_sql("part", "p_partkey", 1, 3), gram_sql("supplier", "s_suppkey", 2, 3)
query("gram_hadamard", f"SELECT a.p, a.q, a.g * b.g AS g FROM ({_G1}) a JOIN ({_G2}) b ON a.p = b.p AND a.q = b.q")(lambda s, d: small.gram_hadamard(_seeded(s, d, "part", "p_partkey", 1, 3), _seeded(s, d, "supplier", "s_suppkey", 2, 3), 3))


def _small_matrix():
    return np.array([[1.0, 2.0, -1.0], [0.0, 3.0, 4.0], [5.0, -2.0, 1.0]])


def project_sql() -> str:
    m = _small_matrix()
    cells = ", ".join(" + ".join(f"{float(m[p, q])} * {seed_sql('p_partkey', 1, p)}" for p in range(3)) + f" + 0.0 AS x{q}" for q in range(3))
    return f"SELECT p_partkey AS idx, {cells} FROM part"


for _how in ("literal", "broadcast_variable", "broadcast_join", "two_stage"):
    query(f"project_{_how}", project_sql())(lambda s, d, how=_how: shown(small.rows_times_small(_seeded(s, d, "part", "p_partkey", 1, 3), _small_matrix(), how), 3))


def update_sql(tensor: str, rank: int) -> str:
    """One update of the first factor with the inverse in closed form (ranks 1 and 2)."""
    base = f"t AS ({tensor}), m AS ({product_sql('SELECT * FROM t', 1, rank).replace('WITH t AS (SELECT * FROM t) ', '')}), bi AS (SELECT DISTINCT j AS x FROM t), ci AS (SELECT DISTINCT k AS x FROM t)"
    g = lambda p, q: f"((SELECT sum({seed_sql('x', 2, p)} * {seed_sql('x', 2, q)}) FROM bi) * (SELECT sum({seed_sql('x', 3, p)} * {seed_sql('x', 3, q)}) FROM ci))::DOUBLE"
    if rank == 1:
        return f"WITH {base}, g AS (SELECT {g(0, 0)} AS a) SELECT idx, round(x0 / a, 6) + 0.0 AS x0 FROM m, g"
    return f"WITH {base}, g AS (SELECT {g(0, 0)} AS a, {g(0, 1)} AS b, {g(1, 1)} AS d) SELECT idx, round((x0 * d - x1 * b) / (a * d - b * b), 6) + 0.0 AS x0, round((x1 * a - x0 * b) / (a * d - b * b), 6) + 0.0 AS x1 FROM m, g"


def _update(rank: int, order: str = "left", tensor: str = "sales_psm") -> Callable[[SparkSession, str], DataFrame]:
    def run(s: SparkSession, d: str) -> DataFrame:
        x = Scratch(s, tensor).put(TENSORS[tensor](s, d), "x")
        return shown(als.update_factor(x, 1, seed_factors(x, rank), rank, order=order), rank, 6)

    return run


query("update_factor_r1", update_sql(T_PSM, 1))(_update(1))
query("update_factor_r2", update_sql(T_PSM, 2))(_update(2))
query("update_factor_right_first", update_sql(T_NNM, 2))(_update(2, "right", "trade_nnm"))
query("update_factor_trade", update_sql(T_NNM, 2))(_update(2, "left", "trade_nnm"))
query("column_norms", "SELECT " + ", ".join(f"sqrt(sum({seed_sql('p_partkey', 1, r)} * {seed_sql('p_partkey', 1, r)})::DOUBLE) AS n{r}" for r in range(3)) + " FROM part")(
    lambda s, d: (lambda n: s.createDataFrame([tuple(float(x) for x in n)], ", ".join(f"n{r} double" for r in range(3))))(small.normalize_columns(_seeded(s, d, "part", "p_partkey", 1, 3), 3)[1])
)
query("unit_columns", "SELECT p_partkey AS idx, " + ", ".join(f"round({seed_sql('p_partkey', 1, r)} / (SELECT sqrt(sum({seed_sql('p_partkey', 1, r)} * {seed_sql('p_partkey', 1, r)})::DOUBLE) FROM part), 9) + 0.0 AS x{r}" for r in range(3)) + " FROM part")(
    lambda s, d: shown(small.normalize_columns(_seeded(s, d, "part", "p_partkey", 1, 3), 3)[0], 3, 9)
)


def _singular(s: SparkSession, d: str) -> DataFrame:
    """A factor of ten columns that repeat with period seven."""
    n = F.col("p_partkey").cast("bigint")
    f = tensors.table(s, d, "part").select(n.alias("idx"), F.array(*[((n * (2 * r + 3) + 5 * r + 1) % 7 - 3).cast("double") for r in range(10)]).alias("f"))
    return s.createDataFrame([(small.numeric_rank(f, 10),)], "rank int")


query("numeric_rank", "SELECT 7 AS rank")(_singular)


# ---- alternating least squares


def _als_r1(s: SparkSession, d: str, l1: float = 0.0) -> DataFrame:
    x = Scratch(s, "trade").put(tensors.trade_nnm(s, d), "x")
    m = als.cp_als(x, 1, sweeps=3, init=seed_factors(x, 1), strategy="chained", l1=l1)
    rows = None
    for mode in (1, 2, 3):
        one = m.factors[mode].select(F.lit(mode).alias("mode"), "idx", F.round(F.abs(F.get("f", 0)), 6).alias("x"))
        rows = one if rows is None else rows.unionByName(one)
    return rows.unionByName(s.createDataFrame([(0, 0, round(float(m.weights[0]), 3))], "mode int, idx long, x double"))


def als_r1_sql(sweeps: int = 3, l1: float = 0.0) -> str:
    """Rank one: each update is a product with the other two, divided by their squares, then scaled to length one.

    ``l1``: entries of the scaled column come nearer to zero by so much, and vanish within it.
    """
    parts = [f"t AS MATERIALIZED ({T_NNM})", f"b0 AS (SELECT idx, {seed_sql('idx', 2, 0)}::DOUBLE AS x FROM (SELECT DISTINCT j AS idx FROM t))", f"c0 AS (SELECT idx, {seed_sql('idx', 3, 0)}::DOUBLE AS x FROM (SELECT DISTINCT k AS idx FROM t))"]
    names = {2: "b0", 3: "c0"}
    for n in range(1, sweeps + 1):
        for mode in (1, 2, 3):
            p, q = others(mode)
            f, g, own = names[p], names[q], f"{'abc'[mode - 1]}{n}"
            parts.append(f"{own}r AS MATERIALIZED (SELECT t.{MODES[mode - 1]} AS idx, sum(v * f.x * g.x) / ((SELECT sum(x * x) FROM {f}) * (SELECT sum(x * x) FROM {g})) AS x FROM t JOIN {f} f ON t.{MODES[p - 1]} = f.idx JOIN {g} g ON t.{MODES[q - 1]} = g.idx GROUP BY 1)")
            unit = f"x / (SELECT sqrt(sum(x * x)) FROM {own}r)"
            parts.append(f"{own} AS MATERIALIZED (SELECT idx, sign({unit}) * greatest(abs({unit}) - {l1}, 0.0) AS x FROM {own}r)")
            names[mode] = own
    last = sweeps
    out = " UNION ALL ".join(f"SELECT {m} AS mode, idx, round(abs(x), 6) AS x FROM {names[m]}" for m in (1, 2, 3))
    return f"WITH {', '.join(parts)} {out} UNION ALL SELECT 0, 0, round(sqrt(sum(x * x)), 3) FROM c{last}r"


query("als_r1_3sweeps", als_r1_sql())(_als_r1)
query("als_r1_sparse_factors", als_r1_sql(3, 0.05))(lambda s, d: _als_r1(s, d, 0.05))


def als_r2_sql(nonneg: bool = False) -> str:
    """One sweep at rank two: the inverse in closed form, columns scaled to length one after each update."""
    parts = [f"t AS MATERIALIZED ({T_NNM})"]
    parts += [f"f{m} AS MATERIALIZED (SELECT idx, {seed_sql('idx', m, 0)}::DOUBLE AS x0, {seed_sql('idx', m, 1)}::DOUBLE AS x1 FROM (SELECT DISTINCT {MODES[m - 1]} AS idx FROM t))" for m in (2, 3)]
    names = {2: "f2", 3: "f3"}
    cut = (lambda e: f"greatest({e}, 0.0)") if nonneg else (lambda e: e)
    for mode in (1, 2, 3):
        p, q = others(mode)
        f, g = names[p], names[q]
        cell = lambda a, b: f"(SELECT sum(x{a} * x{b}) FROM {f}) * (SELECT sum(x{a} * x{b}) FROM {g})"  # noqa: B023, E731
        parts.append(f"m{mode} AS MATERIALIZED (SELECT t.{MODES[mode - 1]} AS idx, sum(v * f.x0 * g.x0) AS x0, sum(v * f.x1 * g.x1) AS x1 FROM t JOIN {f} f ON t.{MODES[p - 1]} = f.idx JOIN {g} g ON t.{MODES[q - 1]} = g.idx GROUP BY 1)")
        parts.append(f"g{mode} AS MATERIALIZED (SELECT {cell(0, 0)} AS a, {cell(0, 1)} AS b, {cell(1, 1)} AS d)")
        parts.append(f"r{mode} AS MATERIALIZED (SELECT idx, {cut('(x0 * d - x1 * b) / (a * d - b * b)')} AS x0, {cut('(x1 * a - x0 * b) / (a * d - b * b)')} AS x1 FROM m{mode}, g{mode})")
        parts.append(f"n{mode} AS MATERIALIZED (SELECT idx, x0 / (SELECT sqrt(sum(x0 * x0)) FROM r{mode}) AS x0, x1 / (SELECT sqrt(sum(x1 * x1)) FROM r{mode}) AS x1 FROM r{mode})")
        names[mode] = f"n{mode}"
    return f"WITH {', '.join(parts)} " + " UNION ALL ".join(f"SELECT {m} AS mode, idx, round(x0, 6) + 0.0 AS x0, round(x1, 6) + 0.0 AS x1 FROM n{m}" for m in (1, 2, 3))


def _als_r2(s: SparkSession, d: str, **options) -> DataFrame:
    x = Scratch(s, "trade").put(tensors.trade_nnm(s, d), "x")
    m, rows = als.cp_als(x, 2, sweeps=1, init=seed_factors(x, 2), **options), None
    for mode in (1, 2, 3):
        one = shown(m.factors[mode], 2, 6).select(F.lit(mode).alias("mode"), "*")
        rows = one if rows is None else rows.unionByName(one)
    return rows


query("als_r2_sweep", als_r2_sql())(_als_r2)
query("als_r2_sweep_grid", als_r2_sql())(lambda s, d: _als_r2(s, d, strategy="grid"))
query("als_r2_sweep_nonnegative", als_r2_sql(True))(lambda s, d: _als_r2(s, d, nonneg=True))


def _fit_trace(tensor: str, rank: int, sweeps: int, init="hash", **options) -> Callable[[SparkSession, str], DataFrame]:
    def run(s: SparkSession, d: str) -> DataFrame:
        x = Scratch(s, tensor).put(TENSORS[tensor](s, d), "x")
        start = seed_factors(x, rank) if init == "seed" else init
        m = als.cp_als(x, rank, sweeps=sweeps, init=start, **options)
        return s.createDataFrame([(n + 1, float(f)) for n, f in enumerate(m.fits)], "sweep int, fit double")

    return run


def _never_falls(trace: DataFrame) -> DataFrame:
    return trace.agg(F.count("*").alias("sweeps"), F.transform(F.array_sort(F.collect_list(F.struct("sweep", "fit"))), lambda r: r["fit"]).alias("f")).select("sweeps", F.forall(F.sequence(F.lit(1), F.size("f") - 1), lambda n: F.get("f", n) >= F.get("f", n - 1) - 1e-9).alias("never_falls"))


def _several_starts(s: SparkSession, d: str) -> DataFrame:
    """The best of three starts is no worse than each of them."""
    x = Scratch(s, "blocks").put(tensors.planted_blocks(s, d), "x")
    best = als.multi_start(x, 5, [0, 1, 2], sweeps=1).fits[-1]
    each = [als.cp_als(x, 5, sweeps=1, seed=n).fits[-1] for n in range(3)]
    return s.createDataFrame([(3, bool(all(best >= f - 1e-9 for f in each)))], "starts int, best boolean")


query("several_starts", "SELECT 3 AS starts, true AS best")(_several_starts)
query("fit_trace_planted_lowrank")(_fit_trace("planted_lowrank", 3, 6))
query("fit_trace_planted_blocks")(_fit_trace("planted_blocks", 5, 4, "fiber"))
query("als_r10_sales")(_fit_trace("sales_psm", 10, 1, "seed"))
for _start in ("random", "normal"):
    query(f"fit_trace_{_start}_start", "SELECT 4::BIGINT AS sweeps, true AS never_falls")(
        lambda s, d, how=_start: _never_falls(_fit_trace("planted_lowrank", 3, 4, how, seed=3)(s, d))
    )
query("als_nonnegative")(_fit_trace("trade_nnm", 3, 3, "seed", nonneg=True))
query("als_sparse_factors")(_fit_trace("trade_nnm", 3, 3, "seed", l1=0.05))


def _blocks_model(s: SparkSession, d: str) -> tuple[DataFrame, als.CpModel]:
    x = Scratch(s, "blocks").put(tensors.planted_blocks(s, d), "x")
    return x, als.fix_signs(als.cp_als(x, 5, sweeps=2, init="fiber"))


query("weights_planted_blocks", "SELECT round(sqrt(125.0) * (r_regionkey + 1), 4) AS lambda FROM region")(
    lambda s, d: _blocks_model(s, d)[1].weight_rows().select(F.round("lambda", 4).alias("lambda"))
)
query("concepts_planted", "SELECT CAST(n_nationkey AS BIGINT) AS id, mode, n_regionkey AS region, round(1 / sqrt(5.0), 4) AS weight FROM nation, (SELECT unnest([1, 2, 3]) AS mode)")(
    lambda s, d: (
        lambda m: discovery.concepts(m.factors, 5)
        .join(F.broadcast(m.weight_rows()), "r")
        .select("id", "mode", (F.round(F.col("lambda") / F.sqrt(F.lit(125.0))) - 1).cast("int").alias("region"), F.round("weight", 4).alias("weight"))
    )(_blocks_model(s, d)[1])
)
query("synonyms_planted", "SELECT CAST(a.n_nationkey AS BIGINT) AS query, CAST(b.n_nationkey AS BIGINT) AS neighbour, 1.0::DOUBLE AS sim FROM nation a JOIN nation b ON a.n_regionkey = b.n_regionkey AND a.n_nationkey <> b.n_nationkey")(
    lambda s, d: (lambda m: discovery.synonyms(m.weighted(1), list(range(25)), 4, 5).select("query", "neighbour", F.round("sim", 6).alias("sim")))(_blocks_model(s, d)[1])
)
query("clusters_planted", "SELECT count(*) AS members, count(DISTINCT n_regionkey) AS regions FROM nation GROUP BY n_regionkey")(
    lambda s, d: (
        lambda m: discovery.assign_clusters(m.factors[1]).join(tensors.table(s, d, "nation"), F.col("idx") == F.col("n_nationkey")).groupBy("r").agg(F.count("*").alias("members"), F.count_distinct("n_regionkey").alias("regions")).drop("r")
    )(_blocks_model(s, d)[1])
)


def _bilinear(s: SparkSession, d: str) -> DataFrame:
    m = Scratch(s, "pairs").put(tensors.trade_nnm(s, d).groupBy("i", "j").agg(F.sum("v").alias("v")), "x")
    got = als.bilinear(m, 2, sweeps=3)
    return s.createDataFrame([(n + 1, float(f)) for n, f in enumerate(got.fits)], "sweep int, fit double")


def _svd(s: SparkSession, d: str) -> DataFrame:
    m = Scratch(s, "pairs").put(tensors.trade_nnm(s, d).groupBy("i", "j").agg(F.sum("v").alias("v")), "x")
    _, values, _ = als.truncated_svd(m, 3, sweeps=6)
    return s.createDataFrame([(r, round(float(v), 3)) for r, v in enumerate(values)], "r int, singular double")


query("bilinear")(_bilinear)
query("truncated_svd")(_svd)


def power_sql(rounds: int = 8) -> str:
    """The largest singular value of nation by nation totals, by powers of the matrix on a row of ones."""
    parts = [f"m AS MATERIALIZED (SELECT i, j, sum(v) AS v FROM ({T_NNM}) GROUP BY ALL)", "r0 AS (SELECT j, 1.0::DOUBLE AS x FROM (SELECT DISTINCT j FROM m))"]
    for n in range(1, rounds + 1):
        parts.append(f"a{n} AS MATERIALIZED (SELECT i, sum(v * x) AS y FROM m JOIN r{n - 1} USING (j) GROUP BY 1)")
        parts.append(f"l{n} AS MATERIALIZED (SELECT i, y / (SELECT sqrt(sum(y * y)) FROM a{n}) AS y FROM a{n})")
        parts.append(f"b{n} AS MATERIALIZED (SELECT j, sum(v * y) AS x FROM m JOIN l{n} USING (i) GROUP BY 1)")
        parts.append(f"r{n} AS MATERIALIZED (SELECT j, x / (SELECT sqrt(sum(x * x)) FROM b{n}) AS x FROM b{n})")
    return f"WITH {', '.join(parts)} SELECT round(sqrt(sum(x * x)), 2) AS singular FROM b{rounds}"


def _pairs(s: SparkSession, d: str) -> DataFrame:
    return Scratch(s, "pairs").put(tensors.trade_nnm(s, d).groupBy("i", "j").agg(F.sum("v").alias("v")), "x")


query("largest_singular_value", power_sql())(lambda s, d: (lambda v: s.createDataFrame([(round(float(v[0]), 2),)], "singular double"))(als.truncated_svd(_pairs(s, d), 2, sweeps=8)[1]))
# at rank one the bilinear decomposition is the leading pair of singular vectors, so its weight is that value
query("bilinear_rank_one", power_sql())(lambda s, d: (lambda m: s.createDataFrame([(round(float(m.weights[0]), 2),)], "singular double"))(als.bilinear(_pairs(s, d), 1, sweeps=8)))


def _tucker(s: SparkSession, d: str) -> DataFrame:
    x = Scratch(s, "planted").put(tensors.planted_lowrank(s, d), "x")
    _, core = als.tucker_hooi(x, (3, 3, 3), sweeps=2)
    return s.createDataFrame([(float((core**2).sum()),)], "core_squares double").select(F.round("core_squares", 2).alias("core_squares"))


query("tucker_core_norm", f"SELECT round(sum(v * v), 2) AS core_squares FROM ({TENSOR_SQL['planted_lowrank']})")(_tucker)

# ---- discovery on seeded factors


def long_seed_sql(table: str, column: str, mode: int, rank: int) -> str:
    return " UNION ALL ".join(f"SELECT CAST({column} AS BIGINT) AS idx, {r} AS r, CAST({seed_sql(column, mode, r)} AS DOUBLE) AS x FROM {table}" for r in range(rank))


LONG_PART = long_seed_sql("part", "p_partkey", 1, 3)
query("concepts_by_value", f"SELECT r, 1 AS mode, CAST(n AS INT) AS rank, idx AS id, x AS weight FROM (SELECT *, row_number() OVER (PARTITION BY r ORDER BY x DESC, idx) AS n FROM ({LONG_PART})) WHERE n <= 3")(lambda s, d: discovery.concepts({1: _seeded(s, d, "part", "p_partkey", 1, 3)}, 3))
query("concepts_by_abs", f"SELECT r, 1 AS mode, CAST(n AS INT) AS rank, idx AS id, x AS weight FROM (SELECT *, row_number() OVER (PARTITION BY r ORDER BY abs(x) DESC, idx) AS n FROM ({LONG_PART})) WHERE n <= 3")(lambda s, d: discovery.concepts({1: _seeded(s, d, "part", "p_partkey", 1, 3)}, 3, by="abs"))
query("concepts_at_least", f"SELECT r, 1 AS mode, CAST(row_number() OVER (PARTITION BY r ORDER BY x DESC, idx) AS INT) AS rank, idx AS id, x AS weight FROM ({LONG_PART}) WHERE x >= 6")(lambda s, d: discovery.concepts({1: _seeded(s, d, "part", "p_partkey", 1, 3)}, least=6.0))
DOT = lambda a, b, n: " + ".join(f"{seed_sql(a, 1, r)} * {seed_sql(b, 1, r)}" for r in range(n))


query(
    "vector_operations",
    f"SELECT CAST(p_partkey AS BIGINT) AS idx, ({seed_sql('p_partkey', 1, 0)}) * 3.0::DOUBLE AS first, ({seed_sql('p_partkey', 1, 1)}) * 3.0::DOUBLE AS second FROM part",
)(
    lambda s, d: _seeded(s, d, "part", "p_partkey", 1, 2)
    .withColumn("sum", vec_add(F.col("f"), vec_scale(F.col("f"), 2.0)))
    .select("idx", vec_get(F.col("sum"), 0).alias("first"), vec_get(F.col("sum"), 1).alias("second"))
)


def every_50_sql(expr: str) -> str:
    rows = f"SELECT q.p_partkey AS query, p.p_partkey AS neighbour, {expr} AS sim FROM part q, part p WHERE q.p_partkey % 50 = 0 AND p.p_partkey <> q.p_partkey"
    return f"SELECT query, CAST(n AS INT) AS rank, neighbour, sim FROM (SELECT *, row_number() OVER (PARTITION BY query ORDER BY sim DESC, neighbour) AS n FROM ({rows})) WHERE n <= 5"


def _like_parts(how: str, rank: int, digits: int | None = None) -> Callable[[SparkSession, str], DataFrame]:
    """The parts most like each part whose key is divisible by 50."""

    def run(s: SparkSession, d: str) -> DataFrame:
        f = _seeded(s, d, "part", "p_partkey", 1, rank)
        return discovery.synonyms(f, f.filter("idx % 50 = 0").select("idx"), 5, rank, how, digits=digits)

    return run


query("synonyms_dot", every_50_sql(f"CAST({DOT('q.p_partkey', 'p.p_partkey', 3)} AS DOUBLE)"))(_like_parts("dot", 3))
query("synonyms_cosine", every_50_sql(f"round(({DOT('q.p_partkey', 'p.p_partkey', 3)}) / (sqrt(({DOT('q.p_partkey', 'q.p_partkey', 3)})::DOUBLE) * sqrt(({DOT('p.p_partkey', 'p.p_partkey', 3)})::DOUBLE)), 9)"))(
    _like_parts("cosine", 3, 9)
)
query("synonyms_euclidean", every_50_sql("-round(sqrt((" + " + ".join(f"({seed_sql('q.p_partkey', 1, r)} - {seed_sql('p.p_partkey', 1, r)}) * ({seed_sql('q.p_partkey', 1, r)} - {seed_sql('p.p_partkey', 1, r)})" for r in range(3)) + ")::DOUBLE), 9) + 0.0"))(
    _like_parts("euclidean", 3, 9)
)


def links_sql(least: float) -> str:
    """Every pair of suppliers compared, without classes or cells."""
    a, b = (["(" + seed_sql(f"{t}.s_suppkey", 2, r) + ")::DOUBLE" for r in range(3)] for t in "pq")
    inner = lambda x, y: " + ".join(f"{m} * {n}" for m, n in zip(x, y, strict=True))
    size = f"(sqrt({inner(a, a)}) * sqrt({inner(b, b)}))"
    pairs = f"SELECT p.s_suppkey AS a, q.s_suppkey AS b, ({inner(a, b)}) / {size} AS sim FROM supplier p JOIN supplier q ON p.s_suppkey < q.s_suppkey WHERE {size} > 0"
    return f"SELECT a, b, round(sim, 9) AS sim FROM ({pairs}) WHERE sim >= {least}"


query("synonym_links_lsh", links_sql(0.95))(lambda s, d: discovery.synonym_links(_seeded(s, d, "supplier", "s_suppkey", 2, 3), 3, 0.95).withColumn("sim", F.round("sim", 9)))


def _embedding_top(s: SparkSession, d: str) -> DataFrame:
    """Every row whose id is divisible by 50 against all rows; sums of 32-bit numbers in index order."""
    e = tensors.table(s, d, "embeddings").select(F.col("vec_id").alias("idx"), F.transform("embedding", lambda x: x.cast("double")).alias("f"))
    got = discovery.synonyms(e, e.filter("idx % 50 = 0").select("idx"), 3, 64)
    return got.select("query", "rank", "neighbour", F.round("sim", 5).alias("sim"))


query(
    "embedding_cosine_topk",
    "SELECT query, CAST(n AS INT) AS rank, neighbour, round(sim, 5) AS sim FROM (SELECT *, row_number() OVER (PARTITION BY query ORDER BY sim DESC, neighbour) AS n FROM (SELECT a.vec_id AS query, b.vec_id AS neighbour, list_cosine_similarity(CAST(a.embedding AS DOUBLE[]), CAST(b.embedding AS DOUBLE[])) AS sim FROM embeddings a JOIN embeddings b ON a.vec_id <> b.vec_id WHERE a.vec_id % 50 = 0)) WHERE n <= 3",
)(_embedding_top)


def _seed_likeness_sql(how: str, rank: int = 4) -> str:
    """The likeness of two seeded rows by each measure, rounded."""
    a, b = (["(" + seed_sql(f"{t}.p_partkey", 1, r) + ")::DOUBLE" for r in range(rank)] for t in "qp")
    if how == "pearson":
        a, b = ([f"({x} - ({' + '.join(v)}) / {rank})" for x in v] for v in (a, b))
    inner = lambda x, y: " + ".join(f"{p} * {q}" for p, q in zip(x, y, strict=True))
    if how == "dot":
        return f"round({inner(a, b)}, 7) + 0.0"
    if how == "euclidean":
        gaps = [f"({x} - {y})" for x, y in zip(a, b, strict=True)]
        return f"round(-sqrt({inner(gaps, gaps)}), 7) + 0.0"
    size = f"(sqrt({inner(a, a)}) * sqrt({inner(b, b)}))"
    return f"round(CASE WHEN {size} > 0 THEN ({inner(a, b)}) / {size} ELSE 0.0 END, 7) + 0.0"


query("synonyms_pearson", every_50_sql(_seed_likeness_sql("pearson", 3)))(_like_parts("pearson", 3, 7))
for _how in ("dot", "cosine", "euclidean", "pearson"):
    query(f"synonyms_{_how}_every_50", every_50_sql(_seed_likeness_sql(_how)))(_like_parts(_how, 4, 7))


def _triples_model(s: SparkSession, d: str, least: int, rank: int = 10, sweeps: int = 2, own: Scratch | None = None) -> tuple[als.CpModel, DataFrame]:
    """A decomposition of the text triples of at least that count, and their dictionary.  ``own`` holds the factors."""
    parts = Scratch(s, "triples")
    x, words_ = tensors.text_triples(s, d, parts)
    scratch = Scratch(s, "triples")
    x = scratch.put(linear.threshold(x, least) if least > 1 else x, "x", "zstd")
    words_ = scratch.put(words_, "words")
    parts.drop_all()
    release(s)
    model = als.cp_als(x, rank, sweeps=sweeps, init="fiber", scratch=own)
    scratch.drop(x)  # factors are tables of their own
    return model, words_


def _concepts_text(s: SparkSession, d: str) -> DataFrame:
    """The workload on the filtered tensor: ten components, their three strongest members of each mode, in words."""
    m, words_ = _triples_model(s, d, 3)
    m = als.fix_signs(m)
    return discovery.decode(discovery.concepts(m.factors, 3), words_, F.col("mode"), "id").select("r", "mode", "rank", "id", "label", F.round("weight", 6).alias("weight"))


query("concepts_text_ge3")(_concepts_text)
# what any decomposition must give: three members, best first, each a word of that mode of the filtered tensor
query(
    "concepts_text_ge3_shape",
    f"WITH t AS (SELECT * FROM ({LABEL_SQL['text_triples']}) WHERE v >= 3) SELECT r, mode, least(3, n) AS members, least(3, n) AS words, true AS ordered FROM (SELECT unnest(generate_series(0, 9))::INT AS r), (SELECT 1 AS mode, count(DISTINCT i) AS n FROM t UNION ALL SELECT 2, count(DISTINCT j) FROM t UNION ALL SELECT 3, count(DISTINCT k) FROM t)",
)(
    lambda s, d: _concepts_text(s, d)
    .groupBy("r", "mode")
    .agg(F.count("*").alias("members"), F.count("label").alias("words"), F.sort_array(F.collect_list(F.struct("rank", "weight"))).alias("w"))
    .select("r", "mode", "members", "words", F.forall(F.sequence(F.lit(1), F.size("w")), lambda n: (n == 1) | (F.get("w", n - 1)["weight"] <= F.get("w", n - 2)["weight"])).alias("ordered"))
)


def _synonyms_text(mode: int) -> Callable[[SparkSession, str], DataFrame]:
    """The workload on the full tensor: words whose id is divisible by 50 against all words of a mode, by weighted factor rows."""

    def run(s: SparkSession, d: str) -> DataFrame:
        own = Scratch(s, "als")
        m, words_ = _triples_model(s, d, 1, sweeps=1, own=own)  # no sign of a component changes a cosine
        f = Scratch(s, "triples").put(m.weighted(mode), "weighted")  # read several times
        own.drop_all()
        found = discovery.synonyms(f, f.filter("idx % 50 = 0").select("idx"), 3, 10)
        named = discovery.decode(discovery.decode(found, words_, mode, "query", "word"), words_, mode, "neighbour", "synonym")
        return named.select("query", "rank", "neighbour", "word", "synonym", F.round("sim", 5).alias("sim"))

    return run


for _m, _name in ((1, "np1"), (2, "np2"), (3, "context")):
    query(f"synonyms_text_{_name}")(_synonyms_text(_m))


def _precision(s: SparkSession, d: str) -> DataFrame:
    """Of the four nearest of each nation, the share in its region."""
    found = discovery.synonyms(_blocks_model(s, d)[1].weighted(1), list(range(25)), 4, 5)
    n = tensors.table(s, d, "nation").select(F.col("n_nationkey").cast("bigint").alias("a"), "n_regionkey")
    truth = n.withColumnRenamed("a", "query").join(n.withColumnRenamed("a", "neighbour"), "n_regionkey").filter("query <> neighbour")
    return discovery.precision_at_k(found, truth, 4)


query("precision_planted", "SELECT CAST(n_nationkey AS BIGINT) AS query, 1.0::DOUBLE AS precision FROM nation")(_precision)


def _recovery(s: SparkSession, d: str) -> DataFrame:
    """Share of regions that come out as a component, in each mode."""
    rows = discovery.concepts(_blocks_model(s, d)[1].factors, 5).collect()
    truth = [{r["n_nationkey"] for r in tensors.table(s, d, "nation").filter(F.col("n_regionkey") == g).collect()} for g in range(5)]
    found = lambda m: [{x["id"] for x in rows if x["mode"] == m and x["r"] == r} for r in range(5)]
    return s.createDataFrame([(m, workloads.recovery(found(m), truth)) for m in (1, 2, 3)], "mode int, recovered double")


query("recovery_planted", "SELECT unnest([1, 2, 3]) AS mode, 1.0::DOUBLE AS recovered")(_recovery)
query("congruence_seeded", "SELECT p, q, round(abs(sum(x * y) / (sqrt(sum(x * x)) * sqrt(sum(y * y)))), 9) AS cosine FROM (SELECT a.r AS p, b.r AS q, a.x, b.x AS y FROM (" + long_seed_sql("part", "p_partkey", 1, 3) + ") a JOIN (" + long_seed_sql("part", "p_partkey", 2, 3) + ") b USING (idx)) GROUP BY ALL")(
    lambda s, d: discovery.congruence(_seeded(s, d, "part", "p_partkey", 1, 3), _seeded(s, d, "part", "p_partkey", 2, 3), 3).select("p", "q", F.round("cosine", 9).alias("cosine"))
)
query("trend", f"SELECT r, idx, x, x - lag(x) OVER (PARTITION BY r ORDER BY idx) AS change FROM ({long_seed_sql('nation', 'n_nationkey', 3, 3)})")(lambda s, d: discovery.trend(_seeded(s, d, "nation", "n_nationkey", 3, 3)))
query("clusters_seeded", "SELECT CAST(p_partkey AS BIGINT) AS idx, CASE WHEN abs(a) >= abs(b) AND abs(a) >= abs(c) THEN 0 WHEN abs(b) >= abs(c) THEN 1 ELSE 2 END AS r FROM (SELECT p_partkey, " + ", ".join(f"{seed_sql('p_partkey', 1, r)} AS {n}" for r, n in enumerate("abc")) + " FROM part)")(lambda s, d: discovery.assign_clusters(_seeded(s, d, "part", "p_partkey", 1, 3)))
query("anomalies", f"SELECT *, v - fitted AS residual FROM (SELECT i, j, k, v, ({fitted_sql(3, W3)}) + 0.0 AS fitted FROM ({T_NNM})) ORDER BY abs(v - fitted) DESC, i, j, k LIMIT 20")(
    lambda s, d: (lambda x: discovery.anomalies(x, seed_factors(x, 3), W3, 20).withColumn("fitted", F.col("fitted") + 0.0))(tensors.trade_nnm(s, d))
)
query("slice_errors", f"SELECT k, round(sum((v - fitted) * (v - fitted)) / sum(v * v), 6) AS error FROM (SELECT k, v, ({fitted_sql(3, W3)}) AS fitted FROM ({T_NNM})) GROUP BY 1")(
    lambda s, d: (lambda x: discovery.slice_errors(x, seed_factors(x, 3), W3, "k").select("k", F.round("error", 6).alias("error")))(tensors.trade_nnm(s, d))
)
query("triple_templates", f"SELECT a || ' ' || b || ' ' || c AS template, v FROM ({TRIPLES}) WHERE v >= 3")(lambda s, d: linear.threshold(tensors.text_cells(s, d), 3).select(discovery.render_triple(F.col("a"), F.col("b"), F.col("c")).alias("template"), "v"))
query("component_correlation", "SELECT p, q, round(corr(x, y), 9) AS correlation FROM (SELECT a.r AS p, b.r AS q, a.x, b.x AS y FROM (" + LONG_PART + ") a JOIN (" + LONG_PART + ") b USING (idx)) GROUP BY ALL")(
    lambda s, d: (lambda c: s.createDataFrame([(p, q, round(float(c[p, q]), 9)) for p in range(3) for q in range(3)], "p int, q int, correlation double"))(small.component_correlation(_seeded(s, d, "part", "p_partkey", 1, 3), 3))
)

# ---- costs


def cost_sql(m: str, i: str, j: str, k: str, source: str = "") -> str:
    rows = [
        ("update", "left", f"20*{m} + 200*{i}", "NULL::DOUBLE"),
        ("update", "right", f"20*{m} + 200*{j}*{k}", "NULL::DOUBLE"),
        ("product", "naive", f"10*{j}*{k} + 20*{m}", f"10*{j}*{k} + {m}"),
        ("product", "decoupled", f"50*{m}", f"greatest({j}+{m}, {k}+{m})"),
        ("gram", "column_join", f"100*{k}", f"110*{k}"),
        ("gram", "row_outer", f"100*{k}", "5000::DOUBLE"),
        ("project", "two_stage", f"100*{i}", f"110*{i} + 100"),
        ("project", "broadcast", f"100*{i}", f"100*{i}"),
    ]
    return " UNION ALL ".join(f"SELECT '{a}' AS step, '{b}' AS method, CAST({f} AS DOUBLE) AS flops, CAST({t} AS DOUBLE) AS tuples, CAST({t} AS DOUBLE) * 8 AS bytes {source}" for a, b, f, t in rows)


_KB = workloads.PRESETS["kb_full"]
query("costs_published_sizes", cost_sql(*[f"{float(v)}::DOUBLE" for v in (_KB[3], _KB[0], _KB[1], _KB[2])]))(lambda s, d: costs.as_rows(s, costs.all_costs(_KB[3], _KB[0], _KB[1], _KB[2], 10, 50)))


def _costs_of(name: str) -> Callable[[SparkSession, str], DataFrame]:
    def run(s: SparkSession, d: str) -> DataFrame:
        p = tensors.tensor_profile(Scratch(s, name).put(TENSORS[name](s, d), "x"), name).first()
        return costs.as_rows(s, costs.all_costs(p["nnz"], p["dim_i"], p["dim_j"], p["dim_k"], 10, 50))

    return run


for _name in ("sales_psm", "sales_cps", "trade_nnm"):
    query(f"costs_{_name}", f"WITH d AS (SELECT nnz::DOUBLE AS m, dim_i::DOUBLE AS i, dim_j::DOUBLE AS j, dim_k::DOUBLE AS k FROM ({profile_sql(TENSOR_SQL[_name], _name)})) " + cost_sql("m", "i", "j", "k", "FROM d"))(_costs_of(_name))
query("local_limits")(lambda s, d: s.createDataFrame([(n, workloads.largest_local_side(n, 10, 32 << 30)) for n in (10_000, 10_000_000)], "nnz long, largest_side long"))


def cube_sql(side: int, replicas: int = 1) -> str:
    own = TENSOR_SQL["random_cube"].replace("1000000", str(side))
    if replicas > 1:
        own = own.replace("FROM lineitem)", f"FROM (SELECT * REPLACE (l_linenumber + 8 * c AS l_linenumber) FROM lineitem, (SELECT unnest(generate_series(0, {replicas - 1})) AS c)))")
    return own


def sweep_sql(sides: tuple[int, ...], nnz: Callable[[int], int | None], replicas: Callable[[int | None], int] = lambda n: 1, rank: int = 10, budget: int = 32 << 30) -> str:
    """Nonzeros and the single-machine outcome of each side."""
    parts = []
    for side in sides:
        wanted = nnz(side)
        count = f"(SELECT count(*) FROM ({cube_sql(side, replicas(wanted))}))"
        n = count if wanted is None else f"least({wanted}, {count})"
        parts.append(f"SELECT {side}::BIGINT AS side, {n} AS nnz")
    return f"SELECT side, nnz, CASE WHEN nnz * 48 + {8 * rank * 4} * side <= {budget} THEN 'fits' ELSE 'out of memory' END AS local FROM ({' UNION ALL '.join(parts)})"


#: Rows of the smallest ``lineitem`` table; series with more nonzeros take copies of the rows.
LEAST_ROWS = 6_000
_copies = lambda n: 1 if n is None else -(-n // LEAST_ROWS)
for _name, _sides, _nnz in (
    ("size_sweep_10k_nnz", workloads.SIDES, lambda side: 10_000),
    ("size_sweep_whole_table", (10**6, 10**7, 10**9), lambda side: None),
    ("size_sweep_nnz_is_side_over_50", workloads.SIDES[:4], lambda side: side // 50),
):
    query(_name, sweep_sql(_sides, _nnz, _copies))(lambda s, d, sides=_sides, nnz=_nnz: workloads.size_sweep(s, d, sides, nnz, 10, _copies, timed=False))
STRATEGY_NAMES = ["toolbox", "naive", "decoupled", "per_column", "chained", "broadcast", "fiber", "grid", "arrays"]


def compared_sql(tensor: str, refused: tuple[str, ...]) -> str:
    sums = " + ".join(f"x{r}" for r in range(10))
    names = ", ".join(f"'{n}'" for n in STRATEGY_NAMES)
    gone = ", ".join(f"'{n}'" for n in refused) or "NULL"
    return f"SELECT strategy, CASE WHEN strategy IN ({gone}) THEN 'refused' ELSE 'ran' END AS outcome, CASE WHEN strategy IN ({gone}) THEN NULL ELSE total END AS total FROM (SELECT unnest([{names}]) AS strategy), (SELECT sum({sums}) AS total FROM ({product_sql(tensor, 1, 10)}))"


def _compared(make: Callable[[SparkSession, str], DataFrame], budget: int) -> Callable[[SparkSession, str], DataFrame]:
    def run(s: SparkSession, d: str) -> DataFrame:
        x = Scratch(s, "compare").put(make(s, d), "x")
        return s.createDataFrame([r[:3] for r in workloads.strategies_compared(x, 10, STRATEGY_NAMES, budget)], "strategy string, outcome string, total double")

    return run


# every method on a small tensor; on words naive would write out the whole product and the toolbox is held to 1 MB
query("strategies_on_trade", compared_sql(T_NNM, ()))(_compared(tensors.trade_nnm, 2 << 30))
query("strategies_on_words", compared_sql(LABEL_SQL["text_triples"], ("naive", "toolbox")))(_compared(lambda s, d: tensors.text_triples(s, d)[0], 1 << 20))
query("traffic_measured")(lambda s, d: s.createDataFrame(workloads.measured_traffic(Scratch(s, "traffic").put(tensors.sales_psm(s, d), "x"), 10), "step string, method string, formula_values double, moved_rows double"))
query(
    "earlier_shapes",
    " UNION ALL ".join(f"SELECT '{n}' AS name, {m} AS modes, {' * '.join(f'{float(x)}::DOUBLE' for x in dims)} AS cells, {nnz} AS nnz, 8 * ({nnz} + {float(10)}::DOUBLE * ({' + '.join(map(str, dims))})) AS sparse_bytes" for n, m, dims, nnz in (("prior_sparse", 3, (787, 787, 533), 3_583), ("prior_dense", 3, (3_400, 100, 18), 6_120_000), ("prior_4way", 4, (2_000, 2_000, 6_000, 4_000), 281_000))),
)(
    lambda s, d: s.createDataFrame(
        [(n, len(v) - 1, float(np.prod([float(x) for x in v[:-1]])), v[-1], 8.0 * (v[-1] + 10 * sum(v[:-1]))) for n, v in ((n, workloads.PRIOR_4WAY if n == "prior_4way" else workloads.PRESETS[n]) for n in ("prior_sparse", "prior_dense", "prior_4way"))],
        "name string, modes int, cells double, nnz int, sparse_bytes double",
    )
)

# ---- surrounding operators

query("semi_join_quality", f"SELECT source, count(*) AS n FROM documents WHERE doc_id IN (SELECT doc_id FROM labels WHERE quality = 1) GROUP BY 1")(
    lambda s, d: tensors.table(s, d, "documents").join(tensors.table(s, d, "labels").filter("quality = 1"), "doc_id", "left_semi").groupBy("source").agg(F.count("*").alias("n"))
)
query("anti_join_benchmark", "SELECT doc_id FROM documents WHERE text NOT IN (SELECT text FROM benchmark)")(lambda s, d: tensors.table(s, d, "documents").join(tensors.table(s, d, "benchmark").select("text"), "text", "left_anti").select("doc_id"))
query("topk_nonzeros", f"SELECT * FROM ({T_PSM}) ORDER BY v DESC, i, j, k LIMIT 20")(lambda s, d: tensors.sales_psm(s, d).orderBy(F.col("v").desc(), *MODES).limit(20))
query("topk_per_group", f"SELECT k, i, j, v, CAST(n AS INT) AS rank FROM (SELECT *, row_number() OVER (PARTITION BY k ORDER BY v DESC, i, j) AS n FROM ({T_PSM})) WHERE n <= 3")(lambda s, d: surrounding.top_k(tensors.sales_psm(s, d), ["k"], [F.col("v").desc(), "i", "j"], 3).select("k", "i", "j", "v", "rank"))
query("page_of_nonzeros", f"SELECT * FROM ({T_PSM}) ORDER BY i, j, k LIMIT 10 OFFSET 30")(lambda s, d: tensors.sales_psm(s, d).orderBy(*MODES).offset(30).limit(10))
query("shares_of_components", f"SELECT r, idx, round(abs(x) / sum(abs(x)) OVER (PARTITION BY r), 9) AS share, round(sum(abs(x)) OVER (PARTITION BY r ORDER BY abs(x) DESC, idx ROWS UNBOUNDED PRECEDING) / sum(abs(x)) OVER (PARTITION BY r), 9) AS mass FROM ({long_seed_sql('nation', 'n_nationkey', 1, 3)})")(
    lambda s, d: surrounding.shares(long_rows(_seeded(s, d, "nation", "n_nationkey", 1, 3))).select("r", "idx", F.round("share", 9).alias("share"), F.round("mass", 9).alias("mass"))
)
query("month_change", f"WITH m AS (SELECT j, k, sum(v) AS v FROM ({T_PSM}) GROUP BY ALL) SELECT j, k, v, v - lag(v) OVER (PARTITION BY j ORDER BY k) AS change, sum(v) OVER (PARTITION BY j ORDER BY k RANGE BETWEEN 2 PRECEDING AND CURRENT ROW) AS three FROM m")(lambda s, d: surrounding.month_change(tensors.sales_psm(s, d)))
query("first_second_last", f"SELECT i, first(v ORDER BY k, j) AS first, (list(v ORDER BY k, j))[2] AS second, last(v ORDER BY k, j) AS last FROM ({TENSOR_SQL['events_uth']}) GROUP BY 1")(lambda s, d: surrounding.first_last(tensors.events_uth(s, d)))
query("ranks_of_entries", f"SELECT r, idx, CAST(rank() OVER w AS INT) AS rank, CAST(dense_rank() OVER w AS INT) AS dense, CAST(ntile(4) OVER (PARTITION BY r ORDER BY x DESC, idx) AS INT) AS quarter, round(percent_rank() OVER w, 9) AS share FROM ({long_seed_sql('nation', 'n_nationkey', 2, 2)}) WINDOW w AS (PARTITION BY r ORDER BY x DESC)")(
    lambda s, d: long_rows(_seeded(s, d, "nation", "n_nationkey", 2, 2)).selectExpr("r", "idx", "rank() OVER (PARTITION BY r ORDER BY x DESC) AS rank", "dense_rank() OVER (PARTITION BY r ORDER BY x DESC) AS dense", "ntile(4) OVER (PARTITION BY r ORDER BY x DESC, idx) AS quarter", "round(percent_rank() OVER (PARTITION BY r ORDER BY x DESC), 9) AS share")
)
query("outer_join_pad", f"SELECT p_partkey AS idx, coalesce(x0, 0.0) AS x0 FROM part LEFT JOIN (SELECT i AS idx, sum(v) AS x0 FROM ({T_PSM}) WHERE k = 5 GROUP BY 1) m ON p_partkey = m.idx")(
    lambda s, d: shown(surrounding.pad(linear.slice_of(tensors.sales_psm(s, d), k=5).groupBy(F.col("i").alias("idx")).agg(F.sum("v").alias("x")).select("idx", F.array("x").alias("f")), tensors.table(s, d, "part").select(F.col("p_partkey").alias("idx")), 1), 1)
)
query("support_difference", f"WITH t AS ({T_PSM}), a AS (SELECT i, j FROM t WHERE k = 3), b AS (SELECT i, j FROM t WHERE k = 4) SELECT coalesce(a.i, b.i) AS i, coalesce(a.j, b.j) AS j, CASE WHEN a.i IS NULL THEN 0 ELSE 1 END AS in_first, CASE WHEN b.i IS NULL THEN 0 ELSE 1 END AS in_second FROM a FULL JOIN b ON a.i = b.i AND a.j = b.j")(lambda s, d: surrounding.support_difference(tensors.sales_psm(s, d), 3, 4))
query("set_intersect", f"WITH t AS ({T_PSM}) SELECT i, j FROM t WHERE k < 12 INTERSECT SELECT i, j FROM t WHERE k BETWEEN 12 AND 23")(lambda s, d: (lambda x: x.filter("k < 12").select("i", "j").intersect(x.filter("k BETWEEN 12 AND 23").select("i", "j")))(tensors.sales_psm(s, d)))
query("set_except", f"WITH t AS ({T_PSM}) SELECT i, j FROM t WHERE k < 12 EXCEPT ALL SELECT i, j FROM t WHERE k BETWEEN 12 AND 23")(lambda s, d: (lambda x: x.filter("k < 12").select("i", "j").exceptAll(x.filter("k BETWEEN 12 AND 23").select("i", "j")))(tensors.sales_psm(s, d)))
query("set_union", f"WITH t AS ({T_PSM}) SELECT i, j FROM t WHERE k < 12 UNION SELECT i, j FROM t WHERE k BETWEEN 12 AND 23")(lambda s, d: (lambda x: x.filter("k < 12").select("i", "j").union(x.filter("k BETWEEN 12 AND 23").select("i", "j")).distinct())(tensors.sales_psm(s, d)))
query("pivot_event_types", f"SELECT k, CAST(sum(CASE WHEN j = 0 THEN v END) AS DOUBLE) AS t0, CAST(sum(CASE WHEN j = 1 THEN v END) AS DOUBLE) AS t1 FROM ({TENSOR_SQL['events_uth']}) GROUP BY 1")(
    lambda s, d: tensors.events_uth(s, d).groupBy("k").pivot("j", [0, 1]).agg(F.sum("v")).select("k", F.col("0").alias("t0"), F.col("1").alias("t1"))
)
query("weight_log1p", f"SELECT i, j, k, round(ln(1 + v), 9) AS v FROM ({T_NNM})")(lambda s, d: surrounding.weighted(tensors.trade_nnm(s, d), "log1p").select(*MODES, F.round("v", 9).alias("v")))
query("weight_row_share", f"SELECT i, j, k, round(v / sum(v) OVER (PARTITION BY i), 9) AS v FROM ({T_NNM})")(lambda s, d: surrounding.weighted(tensors.trade_nnm(s, d), "row").select(*MODES, F.round("v", 9).alias("v")))
query("weight_tfidf", f"WITH t AS ({T_PSM}), n AS (SELECT count(DISTINCT k) AS n FROM t), s AS (SELECT i, count(DISTINCT k) AS df FROM t GROUP BY 1) SELECT t.i, j, k, round(v * ln(n / df), 6) AS v FROM t JOIN s USING (i), n")(lambda s, d: surrounding.weighted(tensors.sales_psm(s, d), "tfidf").select(*MODES, F.round("v", 6).alias("v")))
query("theta_pairs", f"SELECT a.n_nationkey::BIGINT AS a, b.n_nationkey::BIGINT AS b, CAST({DOT('a.n_nationkey', 'b.n_nationkey', 3)} AS DOUBLE) AS dot FROM nation a JOIN nation b ON a.n_nationkey < b.n_nationkey")(lambda s, d: surrounding.unordered_pairs(_seeded(s, d, "nation", "n_nationkey", 1, 3)))
query("salted_sum", f"SELECT j, sum(v) AS v FROM ({T_PSM}) GROUP BY 1")(lambda s, d: surrounding.salted_sum(tensors.sales_psm(s, d), "j"))


def _hours(s: SparkSession, d: str) -> DataFrame:
    return tensors.table(s, d, "events").select("event_id", "user_id", "event_type", "value", hour_index(F.col("ts")).alias("h"))


HOURS = f"(SELECT event_id, user_id, event_type, value, {HOUR} AS h FROM events)"
query("range_join", f"SELECT event_id, n_nationkey AS interval FROM {HOURS} e JOIN nation ON h >= n_nationkey * 24 AND h < n_nationkey * 24 + 30")(
    lambda s, d: surrounding.range_join(_hours(s, d).select("event_id", "h"), tensors.table(s, d, "nation").select(F.col("n_nationkey").alias("interval"), (F.col("n_nationkey") * 24).alias("start"), (F.col("n_nationkey") * 24 + 30).alias("end")), "h", "start", "end", 24).select("event_id", "interval")
)


def _as_of(s: SparkSession, d: str) -> DataFrame:
    e = _hours(s, d)
    weights = e.filter("event_id % 7 = 0").groupBy("user_id", "h").agg(F.max("event_id").alias("snapshot"))
    return surrounding.as_of(e.select("event_id", "user_id", "h"), weights, "user_id", "h", "snapshot")


query("as_of_join", f"WITH e AS {HOURS}, w AS (SELECT user_id, h, max(event_id) AS snapshot FROM e WHERE event_id % 7 = 0 GROUP BY ALL) SELECT event_id, e.user_id, e.h, snapshot FROM e ASOF LEFT JOIN w ON e.user_id = w.user_id AND e.h >= w.h")(_as_of)
query("collect_slice", "SELECT i, string_agg(DISTINCT CAST(j AS VARCHAR), ',' ORDER BY CAST(j AS VARCHAR)) AS types FROM (" + TENSOR_SQL["events_uth"] + ") GROUP BY 1")(lambda s, d: tensors.events_uth(s, d).groupBy("i").agg(F.array_join(F.sort_array(F.collect_set(F.col("j").cast("string"))), ",").alias("types")))
query("vector_functions", "SELECT vec_id, round(list_inner_product(CAST(embedding AS DOUBLE[]), CAST(embedding AS DOUBLE[])), 4) AS squares FROM embeddings")(
    lambda s, d: (lambda e: e.select("vec_id", F.round(dot(F.col("f"), F.col("f")), 4).alias("squares")))(tensors.table(s, d, "embeddings").select("vec_id", F.transform("embedding", lambda x: x.cast("double")).alias("f")))
)


def _cosine_udf(s: SparkSession, d: str) -> DataFrame:
    from .functions.udfs import cosine_arrow

    e = tensors.table(s, d, "embeddings").select("vec_id", F.transform("embedding", lambda x: x.cast("double")).alias("f"))
    first = e.filter("vec_id = 0").select(F.col("f").alias("g"))
    return e.crossJoin(F.broadcast(first)).select("vec_id", F.round(cosine_arrow("f", "g"), 5).alias("sim"))  # one row


query("cosine_arrow_udf", "SELECT b.vec_id, round(list_cosine_similarity(CAST(a.embedding AS DOUBLE[]), CAST(b.embedding AS DOUBLE[])), 5) AS sim FROM embeddings a, embeddings b WHERE a.vec_id = 0")(_cosine_udf)


def _group_gram(s: SparkSession, d: str) -> DataFrame:
    from .functions.udfs import group_gram

    f = tensors.table(s, d, "nation").select("n_regionkey", F.col("n_nationkey").cast("bigint").alias("idx"))
    return group_gram(f.select("n_regionkey", F.array(*[seed_entry(F.col("idx"), 1, r).cast("double") for r in range(2)]).alias("f")), "n_regionkey", 2)


query("gram_by_group", " UNION ALL ".join(f"SELECT n_regionkey, {p} AS p, {q} AS q, CAST(sum({seed_sql('n_nationkey', 1, p)} * {seed_sql('n_nationkey', 1, q)}) AS DOUBLE) AS g FROM nation GROUP BY 1" for p, q in ((0, 0), (0, 1), (1, 1))))(_group_gram)


def _udtf(s: SparkSession, d: str) -> DataFrame:
    from .functions import udfs

    udfs.register(s)
    tensors.table(s, d, "benchmark").createOrReplaceTempView("trifold_items")
    return s.sql("SELECT a, b, c, count(*) AS n FROM trifold_items, LATERAL word_triples(text) GROUP BY a, b, c")


query("word_triples_udtf", f"SELECT a, b, c, count(*) AS n FROM (SELECT w[n] AS a, w[n + 1] AS b, w[n + 2] AS c FROM (SELECT w, unnest(generate_series(1, len(w) - 2)) AS n FROM (SELECT {WORDS} AS w FROM benchmark))) GROUP BY ALL")(_udtf)


def _sql_product(s: SparkSession, d: str) -> DataFrame:
    x = tensors.trade_nnm(s, d)
    f = seed_factors(x, R)
    x.createOrReplaceTempView("trifold_tensor")
    wide(f[2], R, "b").createOrReplaceTempView("trifold_b")
    wide(f[3], R, "c").createOrReplaceTempView("trifold_c")
    sums = ", ".join(f"sum(v * b{r} * c{r}) + 0.0D AS x{r}" for r in range(R))
    return s.sql(f"SELECT i AS idx, {sums} FROM trifold_tensor JOIN trifold_b b ON j = b.idx JOIN trifold_c c ON k = c.idx GROUP BY i")


query("sql_product", product_sql(T_NNM, 1, R))(_sql_product)


def _view(s: SparkSession, d: str) -> SparkSession:
    tensors.trade_nnm(s, d).createOrReplaceTempView("trifold_tensor")
    return s


for _name, _text in (
    ("sql_threshold", "SELECT i, j, k, v FROM trifold_tensor WHERE v >= 40"),
    ("sql_mode_sum", "SELECT k, sum(v) AS v FROM trifold_tensor GROUP BY k"),
    ("sql_top_of_slice", "SELECT k, i, j, v FROM (SELECT *, row_number() OVER (PARTITION BY k ORDER BY v DESC, i, j) AS n FROM trifold_tensor) AS t WHERE n <= 3"),
    ("sql_fiber_counts", "SELECT i, j, count(*) AS n FROM trifold_tensor GROUP BY i, j"),
):
    query(_name, _text.replace("FROM trifold_tensor", f"FROM ({T_NNM}) AS x"))(lambda s, d, text=_text: _view(s, d).sql(text))
# months of a tensor added up one after the other
_RUN = "WITH RECURSIVE c(k, total) AS (SELECT k, v FROM m WHERE k = 0 UNION ALL SELECT m.k, c.total + m.v FROM c JOIN m ON m.k = c.k + 1) SELECT k, total FROM c"


def _months_added_up(s: SparkSession, d: str) -> DataFrame:
    Scratch(s, "months").put(linear.mode_sum(tensors.trade_nnm(s, d), ["k"]), "m").createOrReplaceTempView("m")
    return s.sql(_RUN)


query("sql_recursive_months", _RUN.replace("RECURSIVE c", f"RECURSIVE m AS MATERIALIZED (SELECT k, sum(v) AS v FROM ({T_NNM}) GROUP BY k), c"))(_months_added_up)
query("sql_recursive_power", "WITH RECURSIVE p(n, x) AS (SELECT 0, 1.0::DOUBLE UNION ALL SELECT n + 1, x * 0.5 + 1 FROM p WHERE n < 20) SELECT n, x FROM p")(lambda s, d: s.sql("WITH RECURSIVE p(n, x) AS (SELECT 0, 1.0D UNION ALL SELECT n + 1, x * 0.5D + 1 FROM p WHERE n < 20) SELECT n, x FROM p"))
query("word_counts", f"SELECT word, count(*) AS n FROM (SELECT unnest({WORDS}) AS word FROM documents) GROUP BY 1")(lambda s, d: tensors.table(s, d, "documents").select(F.explode(words(F.col("text"))).alias("word")).groupBy("word").agg(F.count("*").alias("n")))

query("build_embeddings_matrix", "SELECT vec_id AS i, CAST(n - 1 AS BIGINT) AS j, CAST(embedding[n] AS DOUBLE) AS v FROM (SELECT vec_id, embedding, unnest(generate_series(1, len(embedding))) AS n FROM embeddings)")(tensors.embeddings_coo)
HASH = f"((i % {P} * 48271 + j % {P} * 69621 + k % {P} * 16807 + 7919) % {P} * 48271 % {P} % 10000)"
query("sample_nonzeros", f"SELECT * FROM ({T_PSM}) WHERE {HASH} < 1000")(lambda s, d: surrounding.sample(tensors.sales_psm(s, d), 0.1))
query("sample_stratified", f"SELECT * FROM ({T_PSM}) WHERE {HASH} < CASE WHEN k = 3 THEN 5000 WHEN k = 4 THEN 10000 ELSE 1000 END")(lambda s, d: surrounding.sample(tensors.sales_psm(s, d), 0.1, by="k", fractions={3: 0.5, 4: 1.0}))
query("weight_map", "SELECT idx, CAST(x AS DOUBLE) AS of_one FROM (SELECT n_nationkey::BIGINT AS idx, " + seed_sql("n_nationkey", 1, 1) + " AS x FROM nation)")(
    lambda s, d: _seeded(s, d, "nation", "n_nationkey", 1, 3).select("idx", F.element_at(weight_map(F.col("f")), 1).alias("of_one"))
)

# ---- streaming: the batch SQL over the same events

query("stream_tumbling", "SELECT date_trunc('hour', ts) AS start, event_type, count(*) AS n FROM events GROUP BY ALL")(lambda s, d: streams.run_to_table(streams.tumbling(streams.events(s, d)), "tumbling"))
query("stream_sliding", "SELECT date_trunc('hour', ts) - to_hours(CAST(h AS BIGINT)) AS start, count(*) AS n, round(sum(value), 4) AS total FROM events, (SELECT unnest([0, 1, 2, 3, 4, 5]) AS h) GROUP BY ALL")(lambda s, d: streams.run_to_table(streams.sliding(streams.events(s, d)), "sliding"))
query(
    "stream_session",
    "WITH g AS (SELECT user_id, ts, CASE WHEN ts < lag(ts) OVER (PARTITION BY user_id ORDER BY ts) + INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS fresh FROM events), n AS (SELECT user_id, ts, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS s FROM g) SELECT user_id, min(ts) AS start, count(*) AS n FROM n GROUP BY user_id, s",
)(lambda s, d: streams.run_to_table(streams.sessions(streams.events(s, d)), "session"))
query("stream_running_counts", "SELECT user_id, event_type, count(*) AS n FROM events GROUP BY ALL")(lambda s, d: streams.run_running_counts(streams.events(s, d), "running"))
query("stream_dedup", "SELECT DISTINCT event_id, user_id FROM events")(lambda s, d: streams.run_to_table(streams.without_repeats(streams.events(s, d)).select("event_id", "user_id"), "dedup", "append"))


def _stream_join(s: SparkSession, d: str) -> DataFrame:
    names = tensors.encode_small(tensors.table(s, d, "events"), "event_type")
    return streams.run_to_table(streams.with_names(streams.events(s, d), names).groupBy("id").agg(F.count("*").alias("n")), "named")


query("stream_static_join", f"SELECT CAST(t.id AS BIGINT) AS id, count(*) AS n FROM events JOIN {TYPES} t ON event_type = label GROUP BY 1")(_stream_join)


def _stream_pairs(s: SparkSession, d: str) -> DataFrame:
    a, b = (streams.events(s, d).filter(F.col("event_type") == t) for t in ("click", "purchase"))
    return streams.run_to_table(streams.followed_by(a, b), "pairs", "append")


query("stream_stream_join", "SELECT a.event_id AS first, b.event_id AS second FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR WHERE a.event_type = 'click' AND b.event_type = 'purchase'")(_stream_pairs)


def _stream_product(s: SparkSession, d: str) -> DataFrame:
    x = Scratch(s, "events").put(tensors.events_uth(s, d), "x")
    types = Scratch(s, "types").put(tensors.encode_small(tensors.table(s, d, "events"), "event_type"), "t")
    factors = {m: Scratch(s, "seed").put(f, f"m{m}") for m, f in seed_factors(x, R).items()}
    got = streams.incremental_mttkrp(streams.events(s, d), lambda b: streams.events_tensor(b.withColumn("ts", F.col("ts").cast("timestamp_ntz")), types), factors, 1, R, "product")
    return shown(got, R)


query("stream_incremental_mttkrp", product_sql(TENSOR_SQL["events_uth"], 1, R))(_stream_product)

# the same over several micro-batches, with repeated rows and rows that come late

FILES = 4
LOW = "(SELECT epoch(min(ts))::BIGINT FROM events)"
STEP = f"(SELECT greatest(1, (epoch(max(ts))::BIGINT - epoch(min(ts))::BIGINT + {FILES}) // {FILES}) FROM events)"
IN_FILES = f"""own AS (SELECT *, epoch(ts) AS sec, CASE WHEN event_id % 97 = 0 THEN {FILES - 1} ELSE CAST(floor((floor(epoch(ts)) - {LOW}) / {STEP}) AS INT) END AS n FROM events),
    dealt AS (SELECT * FROM own UNION ALL SELECT * REPLACE (n + 1 AS n) FROM own WHERE event_id % 50 = 0 AND n < {FILES - 1})"""
query("stream_late_rows", f"WITH {IN_FILES}, w AS (SELECT n, max(max(sec)) OVER (ORDER BY n ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) - 86400 AS mark FROM dealt GROUP BY n) SELECT CAST(n AS BIGINT) AS batch, count(*) AS rows, count(*) FILTER (sec < mark) AS late FROM dealt JOIN w USING (n) GROUP BY ALL")(
    lambda s, d: streams.late_rows(read_stream_events(s, streams.in_batches(s, d)), 86_400)
)
query("stream_dedup_batches", "SELECT DISTINCT event_id, user_id FROM events")(lambda s, d: streams.run_to_table(streams.without_repeats(streams.batch_events(s, d, delay="400 days")).select("event_id", "user_id"), "dedup", "append"))
query("stream_running_counts_batches", f"WITH {IN_FILES} SELECT user_id, event_type, count(*) AS n FROM dealt GROUP BY ALL")(lambda s, d: streams.run_running_counts(streams.batch_events(s, d), "running"))
query("stream_tumbling_batches", f"WITH {IN_FILES} SELECT date_trunc('hour', ts) AS start, event_type, count(*) AS n FROM dealt GROUP BY ALL")(lambda s, d: streams.run_to_table(streams.tumbling(streams.batch_events(s, d, delay="400 days")), "tumbling"))


def _stream_product_batches(s: SparkSession, d: str) -> DataFrame:
    x = Scratch(s, "events").put(tensors.events_uth(s, d), "x")
    types = Scratch(s, "types").put(tensors.encode_small(tensors.table(s, d, "events"), "event_type"), "t")
    factors = {m: Scratch(s, "seed").put(f, f"m{m}") for m, f in seed_factors(x, R).items()}
    e = streams.without_repeats(streams.batch_events(s, d, delay="400 days", files=5))
    got = streams.incremental_mttkrp(e, lambda b: streams.events_tensor(b.withColumn("ts", F.col("ts").cast("timestamp_ntz")), types), factors, 1, R, "product", compact_every=2)
    return shown(got, R)


query("stream_incremental_mttkrp_batches", product_sql(TENSOR_SQL["events_uth"], 1, R))(_stream_product_batches)

__all__ = ["ORACLES", "QUERIES", "cosine"]
