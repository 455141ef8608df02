"""Exact sizes of many cubes over the flat schema, on little disk.

Text columns are numbered, and their numbers and the month share one long, so that a row is a few longs. The rows are
written after each large join. One sort sizes every cube over a beginning of the column order; cubes of few cells are
marked in the same pass; any other cube is a distinct count of its own. Shuffle files go with each step.
"""

import contextlib
import math
import uuid

from pyspark.sql import DataFrame, SparkSession, functions as F

from ..operators.denorm import _small
from ..sources import files
from ..sources.tables import table

#: Rows of values of a table that are numbered at most (text beyond travels as it is), cells of a cube that
#: a task marks in memory, and the room of the shared long.
VALUES, CELLS, ROOM = 10_000, 1 << 20, 1 << 62
#: Settings of a step: its shuffle files are removed when it ends, and small partitions are joined without a sort.
STEP = {"spark.sql.classic.shuffleDependency.fileCleanup.enabled": "true", "spark.sql.adaptive.maxShuffledHashJoinLocalMapThreshold": "64m"}


@contextlib.contextmanager
def _step(spark: SparkSession):
    before = {k: spark.conf.get(k, None) for k in STEP}
    for k, v in STEP.items():
        spark.conf.set(k, v)
    try:
        yield
    finally:
        for k, v in before.items():
            spark.conf.unset(k) if v is None else spark.conf.set(k, v)


class Keys:
    """The month and the columns of each line, `columns` in the order whose beginnings are sized."""

    def __init__(self, spark: SparkSession, sf_dir: str, columns: list[str]):
        self.spark, self.columns = spark, columns
        t = lambda name: table(spark, sf_dir, name)
        nation = t("nation").join(F.broadcast(t("region")), F.col("n_regionkey") == F.col("r_regionkey"))
        place = lambda side: F.broadcast(nation.select(F.col("n_nationkey").alias(f"{side}_key"), F.col("n_name").alias(f"{side}_nation"), F.col("r_name").alias(f"{side}_region")))
        month = F.year("l_shipdate") * 12 + F.month("l_shipdate")
        self.frames = {
            "lines": t("lineitem").select("l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", "l_returnflag", "l_linestatus", month.alias("_month")),
            "orders": t("orders").select("o_orderkey", "o_custkey", "o_orderpriority"),
            "customer": t("customer").join(place("c"), F.col("c_nationkey") == F.col("c_key")).select("c_custkey", "c_nation", "c_region", "c_mktsegment"),
            "part": t("part").select("p_partkey", "p_brand", "p_type"),
            "supplier": t("supplier").join(place("s"), F.col("s_nationkey") == F.col("s_key")).select("s_suppkey", "s_nation", "s_region"),
        }
        months = self.frames["lines"].agg(F.min("_month"), F.max("_month")).first()
        self.first = months[0] or 0
        sizes, self.values = {"period": (months[1] or 0) - self.first + 2}, {}
        for frame in self.frames.values():
            text = [f.name for f in frame.schema if f.name in columns and f.dataType.typeName() == "string"]
            rows = frame.select(*text).distinct().limit(VALUES + 1).collect() if text else []
            if len(rows) <= VALUES:
                self.values |= {c: sorted({r[c] for r in rows} - {None}) for c in text}
        # number 0 is null; the first column has the highest place, as far as the room goes
        self.size, room = {}, 1
        for c in ["period", *columns]:
            n = sizes[c] if c == "period" else len(self.values[c]) + 1 if c in self.values else None
            if n and room * n <= ROOM:
                self.size[c], room = n, room * n
        self.unit = {}
        for c, n in self.size.items():
            room //= n
            self.unit[c] = room

    def frame(self, name: str, *keys: str) -> DataFrame:
        """The join keys, the columns that travel as they are, and the numbered ones as one long `_p_<name>`."""
        df, parts = self.frames[name], []
        if name == "lines":
            parts.append((F.col("_month") - (self.first - 1)).cast("long") * self.unit["period"])
        for c in df.columns:
            if c in self.unit and self.values[c]:
                number = F.create_map(*[F.lit(x) for i, v in enumerate(self.values[c], 1) for x in (v, i * self.unit[c])])[F.col(c)]
                parts.append(number.cast("long"))
        packed = F.lit(0).cast("long")
        for p in parts:
            packed = packed + F.coalesce(p, F.lit(0).cast("long"))
        kept = [c for c in df.columns if c in keys or c in self.columns and c not in self.unit]
        return df.select(*kept, packed.alias(f"_p_{name}"))

    def _raw(self, df: DataFrame, *but: str) -> list[str]:
        return [c for c in df.columns if c in self.columns and c not in but]

    def lines(self) -> DataFrame:
        """Lines with supplier, order and customer."""
        customer, supplier = self.frame("customer", "c_custkey"), self.frame("supplier", "s_suppkey")
        orders = self.frame("orders", "o_orderkey", "o_custkey").join(_small(customer), F.col("o_custkey") == F.col("c_custkey"))
        orders = orders.select("o_orderkey", *self._raw(orders, "o_orderkey"), (F.col("_p_orders") + F.col("_p_customer")).alias("_p_orders"))
        lines = self.frame("lines", "l_orderkey", "l_partkey", "l_suppkey").join(_small(supplier), F.col("l_suppkey") == F.col("s_suppkey"))
        lines = lines.select("l_orderkey", "l_partkey", *self._raw(lines, "l_orderkey", "l_partkey"), (F.col("_p_lines") + F.col("_p_supplier")).alias("_p_lines"))
        met = lines.join(orders, F.col("l_orderkey") == F.col("o_orderkey"))
        return met.select("l_partkey", *self._raw(met, "l_partkey"), (F.col("_p_lines") + F.col("_p_orders")).alias("_p_lines"))

    def with_parts(self, lines: DataFrame) -> DataFrame:
        """packed, and the columns that are not in it: with `lines`, the joins of `sales_wide`."""
        met = lines.join(_small(self.frame("part", "p_partkey")), F.col("l_partkey") == F.col("p_partkey"))
        kinds = {c: "long" if met.schema[c].dataType.typeName() in ("long", "integer") else "string" for c in self._raw(met)}
        return met.select((F.col("_p_lines") + F.col("_p_part")).alias("packed"), *[F.col(c).cast(k).alias(c) for c, k in kinds.items()])

    def _written(self, df: DataFrame, folder: str) -> DataFrame:
        df.write.option("compression", "zstd").parquet(folder)
        return self.spark.read.schema(df.schema).parquet(folder)

    def digit(self, c: str):
        return F.expr(f"packed div {self.unit[c]}L % {self.size[c]}L") if c in self.unit else F.col(c)

    def sizes(self, sets: list[tuple[str, ...]]) -> dict[tuple[str, ...], int]:
        """Rows of the cube over the month and each set of columns; a key is the set as given."""
        folder = f"{files.shared_folder(self.spark)}/keys-{uuid.uuid4().hex}"
        try:
            with _step(self.spark):
                rows = self._written(self.with_parts(self._written(self.lines(), f"{folder}/lines")), f"{folder}/rows")
                files.drop(self.spark, f"{folder}/lines")
                begins = {frozenset(self.columns[:n]): n for n in range(1, len(self.columns) + 1)}
                cells = lambda s: math.prod(self.size[c] for c in ("period", *s))
                small = [s for s in sets if frozenset(s) not in begins and all(c in self.size for c in s) and cells(s) <= CELLS]
                upto, marked = self._pass(rows, small)
                out = {s: upto[begins[frozenset(s)]] for s in sets if frozenset(s) in begins} | dict(zip(small, marked))
                return out | {s: self._distinct(rows, s) for s in sets if s not in out}
        finally:
            files.drop(self.spark, folder)

    def _distinct(self, rows: DataFrame, dims) -> int:
        """Numbered columns as one long, the others beside it."""
        number, n = F.lit(0).cast("long"), 1
        for c in [c for c in ("period", *dims) if c in self.size]:
            number, n = number + self.digit(c) * F.lit(n).cast("long"), n * self.size[c]
        return rows.select(number.alias("packed"), *[c for c in dims if c not in self.size]).distinct().count()

    def _pass(self, rows: DataFrame, small: list) -> tuple[list[int], list[int]]:
        """Sizes by number of first columns, and of the small cubes.

        Rows that share month and first column are in one task, sorted by all columns: a row that differs from the one
        before it within the first n columns begins a row of the cube over them.
        """
        order, unit, size = ["period", *self.columns], self.unit, self.size
        runs: list[list[str]] = []  # numbered columns that follow each other compare as one long
        for c in order:
            if runs and c in unit and runs[-1][-1] in unit and c != order[1]:
                runs[-1].append(c)
            else:
                runs.append([c])
        run = lambda r: F.expr(f"packed % {unit[r[0]] * size[r[0]]}L div {unit[r[-1]]}L") if r[0] in unit else F.col(r[0])
        tables = [(s, [(unit[c], size[c]) for c in ("period", *s)]) for s in small]

        def scan(batches):
            import numpy as np
            import pyarrow as pa
            import pyarrow.compute as pc

            begun, before = np.zeros(len(order), "int64"), {}
            seen = [np.zeros(math.prod(n for _, n in t), bool) for _, t in tables]

            def differs(key, values):
                d = np.empty(len(values), bool)
                d[1:] = values[1:] != values[:-1]
                d[0] = key not in before or before[key] != values[0]
                before[key] = values[-1]
                return d

            for b in batches:
                if not b.num_rows:
                    continue
                new, at = np.zeros(b.num_rows, bool), 0
                for i, r in enumerate(runs):
                    column = b.column(f"k{i}")
                    null = pc.is_null(column).to_numpy(zero_copy_only=False)
                    values = pc.fill_null(column, "" if pa.types.is_string(column.type) else 0).to_numpy(zero_copy_only=False)
                    new |= differs((i, "null"), null)
                    for c in r:
                        new |= differs(c, values // (unit[c] // unit[r[-1]]) if len(r) > 1 else values)
                        begun[at] += int(new.sum())
                        at += 1
                packed = b.column("packed").to_numpy()
                digits = {c: packed // u % n for c, u, n in {(c, unit[c], size[c]) for s in small for c in ("period", *s)}}
                for (s, t), mark in zip(tables, seen):
                    cell = np.zeros(b.num_rows, "int64")
                    for c, (_, n) in zip(("period", *s), t):
                        cell = cell * n + digits[c]
                    mark[cell] = True
            yield pa.RecordBatch.from_pydict({"what": pa.array(range(-len(order), 0), pa.int32()), "cell": pa.array([0] * len(order), pa.int64()), "n": pa.array(begun)})
            for i, mark in enumerate(seen):
                cell = np.flatnonzero(mark).astype("int64")
                yield pa.RecordBatch.from_pydict({"what": pa.array(np.full(len(cell), i, "int32")), "cell": pa.array(cell), "n": pa.array(np.zeros(len(cell), "int64"))})

        keys = [f"k{i}" for i in range(len(runs))]
        dealt = rows.repartition(self.digit("period"), self.digit(self.columns[0]))
        sorted_ = dealt.select("packed", *[run(r).alias(k) for r, k in zip(runs, keys)]).sortWithinPartitions(*keys)
        found = sorted_.mapInArrow(scan, "what int, cell long, n long").groupBy("what", "cell").agg(F.sum("n").alias("n"))
        got = {r.what: r for r in found.groupBy("what").agg(F.sum("n").alias("n"), F.count("*").alias("cells")).collect()}
        upto = [got[i - len(order)].n if i - len(order) in got else 0 for i in range(len(order))]
        return upto, [got[i].cells if i in got else 0 for i in range(len(small))]
