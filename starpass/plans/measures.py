"""Cost measures: counts computed from data, closed formulas of the cost model, and what a plan or a run shows."""

from __future__ import annotations

import math
import re
import time
from collections.abc import Callable, Sequence
from dataclasses import dataclass
from pathlib import Path

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from starpass.model import StarQuery, StarSchema, required_columns
from starpass.operators.star_join import probe, scan_fact, star_join
from starpass.plans.planner import build_dimension, column_widths, estimate

# -- counts over data


def _flagged(schema: StarSchema, q: StarQuery) -> DataFrame:
    """The fact's rows with one 0/1 column for each dimension: does it know the row?"""
    rows = scan_fact(schema, q)
    for use in q.dims:
        key = f"__{use.label}_key"
        keys = build_dimension(schema.dims[use.name], use).select(key).distinct().withColumn(f"hit_{use.label}", F.lit(1))
        rows = rows.join(F.broadcast(keys), rows[use.fact_fk] == keys[key], "left").drop(key)
    return rows.select(*[F.coalesce(f"hit_{u.label}", F.lit(0)).alias(f"hit_{u.label}") for u in q.dims])


def probe_counts(schema: StarSchema, q: StarQuery, order: Sequence[str] | None = None) -> DataFrame:
    """For each dimension in probe order: rows that reach it with early-out, all rows (what a probe without costs), rows that it lets on."""
    labels = list(order or [u.label for u in q.dims])
    prefix, sums = F.lit(1), [F.count("*").alias("s0")]
    for i, label in enumerate(labels):
        prefix = prefix * F.col(f"hit_{label}")
        sums.append(F.coalesce(F.sum(prefix), F.lit(0)).alias(f"s{i + 1}"))
    counted = _flagged(schema, q).agg(*sums)
    rows = [F.struct(F.lit(i).alias("position"), F.lit(x).alias("dim"), F.col(f"s{i}").alias("probes"), F.col("s0").alias("probes_without"), F.col(f"s{i + 1}").alias("survivors")) for i, x in enumerate(labels)]
    return counted.select(F.inline(F.array(*rows)))


def intermediate_rows(schema: StarSchema, q: StarQuery) -> DataFrame:
    """Rows that each stage of a one-join-at-a-time plan writes, in the order of the query; a duplicate key multiplies rows."""
    rows, parts = scan_fact(schema, q), []
    for i, use in enumerate(q.dims):
        rows = probe(rows, schema, q, [use.label], semi=False)
        parts.append(rows.agg(F.count("*").alias("rows")).select(F.lit(i).alias("stage"), F.lit(use.label).alias("dim"), "rows"))
    out = parts[0]
    for p in parts[1:]:
        out = out.unionAll(p)
    return out


def selectivity(schema: StarSchema, q: StarQuery) -> DataFrame:
    """Share of the fact's rows that each dimension knows, and that all know."""
    both = F.lit(1)
    for u in q.dims:
        both = both * F.col(f"hit_{u.label}")
    names = [(u.label, F.sum(f"hit_{u.label}")) for u in q.dims] + [("all", F.sum(both))]
    counted = _flagged(schema, q).agg(F.count("*").alias("total"), *[F.coalesce(c, F.lit(0)).alias(f"m_{n}") for n, c in names])
    rows = [F.struct(F.lit(n).alias("dim"), F.col(f"m_{n}").alias("matched"), F.col("total").alias("total"), F.round(F.try_divide(F.col(f"m_{n}"), F.col("total")), 9).alias("sigma")) for n, _ in names]
    return counted.select(F.inline(F.array(*rows)))


def dim_table_rows(schema: StarSchema, q: StarQuery) -> DataFrame:
    """Rows of each dimension and of the table built from it, and the columns that the table carries besides its key."""
    out = None
    for use in q.dims:
        flag = F.expr(use.predicate) if use.predicate else F.lit(True)
        one = schema.dims[use.name].agg(F.count("*").alias("total"), F.count(F.when(flag, 1)).alias("rows")).select(F.lit(use.label).alias("dim"), "total", "rows", F.lit(len(use.aux)).alias("aux_columns"))
        out = one if out is None else out.unionAll(one)
    return out


def needed_values(fact: DataFrame, queries: dict[str, StarQuery]) -> DataFrame:
    """The fact columns that each query reads, and the values in them: one scan of these columns."""
    wanted = {name: required_columns(q, fact.columns) for name, q in queries.items()}
    counted = fact.agg(*[F.count(c).alias(c) for c in fact.columns if any(c in w for w in wanted.values())])
    rows = [F.struct(F.lit(name).alias("query"), F.lit(len(w)).alias("columns"), sum((F.col(c) for c in w), F.lit(0).cast("long")).alias("fact_values")) for name, w in wanted.items()]
    return counted.select(F.inline(F.array(*rows)))


def table_bytes(tables: dict[str, DataFrame]) -> DataFrame:
    """Bytes of each table's rows: fixed types by their width, strings by their length in UTF-8."""
    out = None
    for name, df in tables.items():
        strings = [c for c, t in df.dtypes if t == "string"]
        fixed = sum(column_widths(df.drop(*strings)))
        row = sum((F.coalesce(F.octet_length(c), F.lit(0)) for c in strings), F.lit(fixed).cast("long"))
        one = df.agg(F.coalesce(F.sum(row), F.lit(0)).alias("bytes")).select(F.lit(name).alias("table"), "bytes")
        out = one if out is None else out.unionAll(one)
    return out


def memory_needs(sizes: DataFrame, uses: DataFrame, slots: int, memory: int) -> DataFrame:
    """node_memory and predict_memory over measured sizes: for each query of uses (query, table), each sharing, all tables at once or one at a time."""
    held = uses.join(F.broadcast(sizes), "table").groupBy("query").agg(F.sum("bytes").alias("all"), F.max("bytes").alias("top"))  # a row for each dimension
    needs = [F.struct(F.lit(s).alias("sharing"), F.lit(int(one)).alias("one_at_a_time"), (F.col("top" if one else "all") * n).alias("bytes")) for s, n in (("node", 1), ("task", slots)) for one in (False, True)]
    return held.select("query", F.inline(F.array(*needs))).withColumn("fits", (F.col("bytes") <= memory).cast("int"))


def dealt_loads(fact: DataFrame, key: str, *, dims: int, nodes: int, slots: int, tasks: int) -> DataFrame:
    """table_loads over data: rows go to tasks by key, tasks to workers in turn; a task, worker or node that gets no row loads nothing."""
    dealt = fact.select(F.pmod(key, F.lit(tasks)).alias("task")).distinct()
    places = {"node": F.col("task") % nodes, "worker": F.col("task") % (nodes * slots), "task": F.col("task")}
    counted = dealt.agg(*[F.countDistinct(c).alias(s) for s, c in places.items()])
    return counted.select(F.inline(F.array(*[F.struct(F.lit(s).alias("sharing"), (F.col(s) * dims).alias("loads")) for s in places])))


def scaleout_rows(schema: StarSchema, q: StarQuery, nodes: Sequence[int]) -> DataFrame:
    """scaleout_time in rows: each node builds all tables, probes (with early-out, in the query's order) are dealt out, and one task gathers the groups."""
    build = dim_table_rows(schema, q).agg(F.sum("rows").alias("build"))
    work = probe_counts(schema, q).agg(F.sum("probes").alias("work"))
    groups = star_join(schema, q, sort=None).agg(F.count("*").alias("groups"))
    rows = [F.struct(F.lit(n).alias("nodes"), scaleout_time(F.col("build"), F.col("work"), F.col("groups"), n).cast("double").alias("rows")) for n in nodes]
    return build.crossJoin(work).crossJoin(groups).select(F.inline(F.array(*rows)))  # one row each


def combiner_rows(schema: StarSchema, queries: dict[str, StarQuery], tasks: int = 16) -> DataFrame:
    """Rows that a grouping shuffles without and with a combiner, if tasks take the fact's rows by order key."""
    out = None
    for name, q in queries.items():
        wider = StarQuery(q.fact, q.dims, q.measures, (*q.group_by, "lo_orderkey"), q.fact_predicate)
        rows = probe(scan_fact(schema, wider), schema, wider, [u.label for u in q.dims])
        task = F.pmod("lo_orderkey", F.lit(tasks)).alias("task")
        groups = rows.groupBy(task, *q.group_by).agg(F.count("*").alias("n"))
        one = groups.agg(F.coalesce(F.sum("n"), F.lit(0)).alias("without"), F.count("*").alias("with_combiner")).select(F.lit(name).alias("query"), "without", "with_combiner")
        out = one if out is None else out.unionAll(one)
    return out


def table_profile(tables: dict[str, DataFrame]) -> DataFrame:
    """Rows of each table, and its share of all rows."""
    out = None
    for name, df in tables.items():
        one = df.agg(F.count("*").alias("rows")).select(F.lit(name).alias("table"), "rows")
        out = one if out is None else out.unionAll(one)
    total = out.agg(F.sum("rows").alias("total"))
    return out.crossJoin(total).select("table", "rows", F.round(F.col("rows") / F.col("total"), 9).alias("share"))  # one row on the right


def result_diff(a: DataFrame, b: DataFrame) -> DataFrame:
    """Rows of either that the other lacks, with their multiplicity."""
    b = b.select(*a.columns)
    return a.exceptAll(b).unionAll(b.exceptAll(a))


def estimate_error(schema: StarSchema, q: StarQuery, fact_rows: int, survivors: int) -> float:
    """Q-error of the survivors that independent selectivities predict."""
    guess = float(fact_rows)
    for s in estimate(schema, q).values():
        guess *= s.sigma
    return max(guess, 1.0) / max(survivors, 1) if guess > survivors else max(survivors, 1) / max(guess, 1.0)


# -- formulas


def table_loads(sharing: str, *, dims: int, nodes: int, slots: int, tasks: int) -> int:
    """How often tables are built or unpacked on the cluster."""
    return dims * {"node": nodes, "worker": nodes * slots, "task": tasks}[sharing]


def node_memory(table_bytes: Sequence[int], slots: int, sharing: str, one_at_a_time: bool = False) -> int:
    """Bytes of tables on a node: one copy, or one for each slot; a one-join-at-a-time plan holds one table at once."""
    need = max(table_bytes, default=0) if one_at_a_time else sum(table_bytes)
    return need * (1 if sharing == "node" else slots)


def predict_memory(table_bytes: Sequence[int], *, slots: int, memory: int, sharing: str, one_at_a_time: bool = False) -> bool:
    """Does it fit?"""
    return node_memory(table_bytes, slots, sharing, one_at_a_time) <= memory


def scaleout_time(build: float, probe_work: float, rest: float, nodes: int) -> float:
    """Building takes as long on any number of nodes, probing is dealt out."""
    return build + probe_work / nodes + rest


def break_even_nodes(build: float, probe_work: float) -> float:
    """Nodes at which building takes as long as probing."""
    return probe_work / build if build else math.inf


def splits_per_node(splits: int, nodes: int) -> float:
    return splits / nodes


def speedup(base: Sequence[float], ours: Sequence[float], subtract: float = 0.0) -> dict[str, float]:
    """Range, arithmetic and geometric mean of baseline over ours; subtract takes seconds off each baseline run (a what-if)."""
    r = [(b - subtract) / o for b, o in zip(base, ours, strict=True)]
    return {"min": min(r), "max": max(r), "mean": sum(r) / len(r), "geomean": math.exp(sum(map(math.log, r)) / len(r))}


@dataclass(frozen=True)
class PlanCosts:
    """The cost model's quantities for a query in a given order: F fact rows, survivors after each prefix, table sizes."""

    fact_rows: int
    prefix_rows: tuple[int, ...]
    table_bytes: tuple[int, ...]
    table_rows: tuple[int, ...]

    def probes(self) -> int:
        return self.fact_rows + sum(self.prefix_rows[:-1])

    def intermediate(self, plan: str) -> int:
        """Rows written between stages: none, after each join, or after the first pass alone."""
        return {"single": 0, "one_at_a_time": sum(self.prefix_rows), "staged": sum(self.prefix_rows[:-1]), "first_then_rest": self.prefix_rows[0]}[plan]

    def join_shuffle(self, plan: str) -> int:
        if plan != "repartition":
            return 0
        return sum((self.fact_rows, *self.prefix_rows)[:-1]) + sum(self.table_rows)

    def jobs(self, plan: str) -> int:
        return 2 if plan == "single" else len(self.prefix_rows) + 2


# -- what a plan and a run show


def plan_text(df: DataFrame) -> str:
    return df._jdf.queryExecution().explainString(df.sparkSession._jvm.org.apache.spark.sql.execution.ExplainMode.fromString("formatted"))


def plan_shape(df: DataFrame) -> dict[str, int]:
    """Operators of the physical plan by kind, without broadcast exchanges among the exchanges."""
    tree = plan_text(df).split("\n\n")[0]
    kinds = ("BroadcastHashJoin", "SortMergeJoin", "ShuffledHashJoin", "BroadcastExchange", "BroadcastNestedLoopJoin", "MapInArrow")
    out = {k: len(re.findall(rf"\b{k}\b", tree)) for k in kinds}
    out["Exchange"] = len(re.findall(r"(?<![A-Za-z])Exchange\b", tree))
    return out


def scanned_columns(df: DataFrame, marker: str) -> int:
    """Columns that the scan of the path with this marker reads."""
    for block in plan_text(df).split("\n\n"):
        if "Scan parquet" in block and marker in block and (m := re.search(r"Output \[(\d+)\]", block)):
            return int(m[1])
    return -1


def stage_widths(schema: StarSchema, q: StarQuery) -> dict[str, int]:
    """Bytes of a fact row as scanned by the query, and of all columns."""
    fact = schema.facts[q.fact]
    return {"needed": sum(column_widths(fact.select(*required_columns(q, fact.columns)))), "all": sum(column_widths(fact))}


def storage_footprint(paths: dict[str, str]) -> dict[str, int]:
    """Bytes of local folders, without checksums and markers."""
    return {k: sum(f.stat().st_size for f in Path(p.removeprefix("file:")).rglob("*") if f.is_file() and not f.name.startswith((".", "_"))) for k, p in paths.items()}


def time_query(fn: Callable[[], DataFrame], runs: int = 3) -> dict[str, float]:
    """Seconds of whole runs into a sink that keeps nothing; the file cache stays warm."""
    times = []
    for _ in range(runs):
        t = time.perf_counter()
        fn().write.format("noop").mode("overwrite").save()
        times.append(time.perf_counter() - t)
    return {"mean": sum(times) / runs, "min": min(times), "median": sorted(times)[runs // 2]}


def observed_metrics(df: DataFrame) -> dict[str, int]:
    """Run a frame into a sink that keeps nothing; sums of Spark's own metrics by operator and name (bytes, rows, milliseconds).

    Of interest: "BroadcastExchange.dataSize" (tables in memory), ".buildTime", ".broadcastTime", "Scan.scanTime", "Scan.filesSize", "Exchange.dataSize".
    """
    df.collect()
    out: dict[str, int] = {}
    todo = [df._jdf.queryExecution().executedPlan()]
    while todo:
        node = todo.pop()
        kind = node.getClass().getSimpleName()
        if kind == "AdaptiveSparkPlanExec":
            todo.append(node.executedPlan())
            continue
        if kind.endswith("QueryStageExec"):
            todo.append(node.plan())
            continue
        name = "Scan" if "Scan" in kind else "Exchange" if kind.startswith("ShuffleExchange") else kind.removesuffix("Exec")
        metrics = node.metrics().iterator()
        while metrics.hasNext():
            pair = metrics.next()
            key = f"{name}.{pair._1()}"
            out[key] = out.get(key, 0) + max(0, pair._2().value())
        children = node.children().iterator()
        while children.hasNext():
            todo.append(children.next())
    return out


def build_share(metrics: dict[str, int], seconds: float) -> float:
    """Part of a run that goes into collecting, building and sending the dimension tables, had they been made one after another."""
    spent = sum(metrics.get(f"BroadcastExchange.{k}", 0) for k in ("collectTime", "buildTime", "broadcastTime"))
    return min(1.0, spent / 1000 / seconds) if seconds else 0.0
