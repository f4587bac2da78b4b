"""The experiment workloads, each as a Spark table and as the same table in SQL."""

from __future__ import annotations

from dataclasses import dataclass, field, replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..sources.io import load, rows
from ..spec import CubeSpec, Measure

# Multipliers of the integer mixes that stand in for a generator,
# for order, part, supplier, line, days since 1995 and quantity.
MIXES = (
    (7919, 104729, 1299709, 15485863, 31, 17),
    (6101, 50021, 999983, 32452843, 611, 1009),
    (3571, 88001, 700001, 49979687, 7177, 2003),
    (2221, 65003, 510007, 67867967, 9973, 3001),
    (1117, 41011, 330017, 86028121, 5501, 4001),
    (509, 23003, 170029, 15486277, 4273, 5003),
    (4421, 71011, 420001, 32452867, 3001, 6007),
    (8117, 90007, 610031, 49979693, 2011, 7001),
    (9649, 37003, 850009, 67867979, 1013, 8009),
    (1721, 59009, 270001, 86028157, 6007, 9001),
    (6947, 13001, 930011, 15485867, 7001, 1511),
)

# The worked example, one digit for each dim.
EXAMPLE = "11111 11112 11122 11211 21111 21121 21122 31111 31121 31122 31221 31223 41111 42111 42112 43121"

_SPARK = {"idiv": "div", "days": "datediff(CAST(l_shipdate AS DATE), DATE'1995-01-01')", "k": "CAST(get_json_object(props, '$.k') AS INT)", "long": "BIGINT"}
_DUCK = {"idiv": "//", "days": "datediff('day', DATE '1995-01-01', CAST(l_shipdate AS DATE))", "k": "CAST(json_extract_string(props, '$.k') AS INTEGER)", "long": "BIGINT"}


@dataclass(frozen=True)
class Workload:
    """``dims``: (name, expression); expressions and ``source`` are SQL with {idiv}, {days} and {k} for what the dialects write differently."""

    name: str
    source: str
    dims: tuple[tuple[str, str], ...]
    min_support: int
    sums: tuple[tuple[str, str], ...] = ()
    tables: tuple[str, ...] = ()
    order: str = "cardinality_desc"
    values: tuple[tuple[int, ...], ...] = field(default=(), repr=False)

    def table(self, spark: SparkSession, sf_dir: str) -> DataFrame:
        """dims and summed columns; only the columns of these expressions are read."""
        if self.values:
            return rows(spark, self.values, ", ".join(f"{n} int" for n, _ in self.dims))
        source = self.source
        for t in self.tables:
            load(spark, sf_dir, t).createOrReplaceTempView(f"_w_{t}")
            source = source.replace(f"<{t}>", f"_w_{t}")
        columns = ", ".join(f"{e} AS {n}" for n, e in self.dims + self.sums).format(**_SPARK)
        return spark.sql(f"SELECT {columns} FROM {source.format(**_SPARK)}")

    def spec(self, **changes: object) -> CubeSpec:
        return CubeSpec(tuple(n for n, _ in self.dims), self.min_support, tuple(Measure(f"sum_{n}", "sum", n) for n, _ in self.sums), self.order).with_(**changes)

    def table_sql(self) -> str:
        if self.values:
            data = ", ".join("(" + ", ".join(map(str, v)) + ")" for v in self.values)
            return f"SELECT * FROM (VALUES {data}) AS v({', '.join(n for n, _ in self.dims)})"
        source = self.source
        for t in self.tables:
            source = source.replace(f"<{t}>", t)
        columns = ", ".join(f"{e} AS {n}" for n, e in self.dims + self.sums)
        return f"SELECT {columns} FROM {source}".format(**_DUCK)

    def cube_sql(self, apex: bool = False, having: str | None = None, most: int | None = None) -> str:
        """The iceberg cube in DuckDB's SQL."""
        names = ", ".join(n for n, _ in self.dims)
        d = len(self.dims)
        sums = "".join(f", CAST(SUM({n}) AS BIGINT) AS sum_{n}" for n, _ in self.sums)
        test = having or f"COUNT(*) >= {self.min_support}"
        if not apex:
            test += f" AND GROUPING({names}) < {(1 << d) - 1}"
        if most is not None:
            test += f" AND {d} - bit_count(CAST(GROUPING({names}) AS BIGINT)) <= {most}"
        return f"SELECT CAST(GROUPING({names}) AS BIGINT) AS cuboid, {names}, CAST(COUNT(*) AS BIGINT) AS support{sums} FROM ({self.table_sql()}) AS t GROUP BY CUBE ({names}) HAVING {test}"

    def with_(self, **changes: object) -> Workload:
        return replace(self, **changes)


def mix(i: int) -> str:
    a, b, e, g, f, q = MIXES[i]
    return f"(l_orderkey*{a} + l_partkey*{b} + l_suppkey*{e} + l_linenumber*{g} + {{days}}*{f} + CAST(l_quantity AS BIGINT)*{q})"


def uniform(i: int, c: int) -> str:
    return f"CAST((({mix(i)} % 1000003) * {c}) {{idiv}} 1000003 AS INT)"


def skewed(i: int, c: int, s: int) -> str:
    """Power skew s >= 0 (0 is even)."""
    u = f"CAST({mix(i)} % 1000 AS BIGINT)"
    return f"CAST(({'*'.join([u] * (s + 1))} * {c}) {{idiv}} {1000 ** (s + 1)} AS INT)"


def synthetic(name: str, cards: tuple[int, ...], m: int, skew: int | None = None, where: str = "") -> Workload:
    dims = tuple((f"d{i + 1}", uniform(i, c) if skew is None else skewed(i, c, skew)) for i, c in enumerate(cards))
    return Workload(name, "<lineitem>" + where, dims, m, tables=("lineitem",))


def tenths(k: int) -> str:
    """A source condition that keeps k tenths of the orders: for the n sweeps of experiments only."""
    return f" WHERE l_orderkey % 10 < {k}"


#: Cardinalities with the sparsity of 10, 22, 25, 80, 100 at 5 M rows, by scale factor, for six dims.
EQUAL_SPARSITY = {"0.1": (7, 15, 18, 56, 70), "0.01": (5, 11, 12, 38, 48), "0.001": (3, 7, 8, 26, 33)}

example = Workload("table1", "", tuple((c, c) for c in "abcde"), 4, order="given", values=tuple(tuple(map(int, x)) for x in EXAMPLE.split()))
events4 = Workload("events4", "<events>", (("user_id", "user_id"), ("day", "CAST(ts AS DATE)"), ("hr", "CAST(hour(ts) AS INT)"), ("event_type", "event_type")), 5, (("cents", "CAST(round(value*100) AS BIGINT)"),), ("events",))
#: The worked example's cube over a given table: five short dims in the given order, support 4.
example_events = Workload(
    "table1",
    "<events>",
    (("a", "CAST(hour(ts) AS INT)"), ("b", "event_type"), ("c", "CAST(day(ts) % 7 AS INT)"), ("d", "CAST({k} % 5 AS INT)"), ("e", "CAST(user_id % 11 AS INT)")),
    4,
    tables=("events",),
    order="given",
)
lineitem6 = Workload(
    "lineitem6",
    "<lineitem>",
    (
        ("suppkey", "l_suppkey"), ("quantity", "CAST(l_quantity AS INT)"), ("discount", "CAST(round(l_discount*100) AS INT)"), ("tax", "CAST(round(l_tax*100) AS INT)"), ("linenumber", "l_linenumber"), ("returnflag", "l_returnflag"),
    ),
    10,
    (("cents", "CAST(round(l_extendedprice*100) AS BIGINT)"),),
    ("lineitem",),
)
_LOG = "<events>"
weblog = Workload("w14_weblog", _LOG, (("user_id", "user_id"), ("day", "CAST(ts AS DATE)"), ("hr", "CAST(hour(ts) AS INT)"), ("content", "{k} % 25")), 5, tables=("events",))
weblog_skew = weblog.with_(name="w14_weblog_skew", dims=weblog.dims[:3] + (("content", "CASE WHEN {k} < 40 THEN 0 ELSE {k} % 25 END"),))
grid8 = Workload(
    "w15_grid8",
    "<lineitem> l JOIN <part> p ON l.l_partkey = p.p_partkey",
    (
        ("d1", "l_partkey % 360"), ("d2", "l_orderkey % 360"), ("d3", "CAST(dayofyear(l_shipdate) {idiv} 2 AS INT)"), ("d4", "l_suppkey % 90"), ("d5", "CAST((year(l_shipdate) - 1995)*12 + month(l_shipdate) - 1 AS INT)"),
        ("d6", "CAST(round(l_tax*100) AS INT)"), ("d7", "l_linenumber"), ("d8", "p_type"),
    ),
    50,
    tables=("lineitem", "part"),
)
star6 = Workload(
    "w17_star6",
    "<lineitem> l JOIN <orders> o ON l.l_orderkey = o.o_orderkey JOIN <customer> c ON o.o_custkey = c.c_custkey JOIN <nation> n ON c.c_nationkey = n.n_nationkey JOIN <region> r ON n.n_regionkey = r.r_regionkey",
    (("region", "r_name"), ("nation", "n_name"), ("segment", "c_mktsegment"), ("priority", "o_orderpriority"), ("status", "o_orderstatus"), ("yr", "CAST(year(o_orderdate) AS INT)")),
    100,
    tables=("lineitem", "orders", "customer", "nation", "region"),
)
docs5 = Workload(
    "w18_docs5",
    "<documents> d LEFT JOIN <labels> l ON d.doc_id = l.doc_id",
    (("lang", "lang"), ("source", "source"), ("size", "CAST(floor(log2(n_chars + 1)) AS INT)"), ("quality", "quality"), ("toxic", "toxic")),
    5,
    tables=("documents", "labels"),
)
talks = Workload("w18_conversations", "<conversations>", (("role", "role"), ("turn", "turn")), 5, (("chars", "CAST(length(text) AS BIGINT)"),), ("conversations",))
vectors = Workload("w18_embeddings", "<embeddings>", (("label", "label"),), 5, tables=("embeddings",))
hosts = Workload("w18_pages", "<pages>", (("host", "regexp_extract(url, '://([^/]+)/', 1)"), ("language", "regexp_extract(url, '://[^/]+/([a-z]+)/', 1)")), 2, tables=("pages",))


#: Cardinalities of the mixes A to D, by the figure's letters.
MIX_CARDS = {"A": (1024, 512, 256, 128, 64, 32, 16, 8, 4, 2), "B": (50,) * 10, "C": (100,) * 10, "D": (200,) * 10}


def points() -> dict[str, Workload]:
    """A point of every workload over its whole tables, sized for sf0.01 (cardinalities of equal sparsity)."""
    dense, _, _, thin, sparse = EQUAL_SPARSITY["0.01"]
    found = [
        *[synthetic(f"w01_full_c{c}", (c,) * 6, 1) for c in (4, 8, 16, 32, 64)],
        synthetic("w02_full_c160", (160,) * 6, 1),
        synthetic("w03_c5_m10", (5,) * 6, 10),
        synthetic("w03_dense_c12_m10", (12,) * 6, 10),
        synthetic("w03_sparse_c38_m10", (38,) * 6, 10),
        synthetic("w03_dense_c12_m100", (12,) * 6, 100),
        synthetic("w03_sparse_c38_m100", (38,) * 6, 100),
        synthetic("w04_c11", (11,) * 6, 10),
        synthetic("w04_c38", (thin,) * 6, 10),
        synthetic("w05_c5", (dense,) * 6, 10),
        synthetic("w05_c48", (sparse,) * 6, 10),
        *[synthetic(f"w06_{n}_d{d}", (c,) * d, 10) for n, c in (("dense", dense), ("sparse", sparse)) for d in (3, 4, 5, 6, 7, 8)],
        *[synthetic(f"w07_{n}_m{m}", (c,) * 6, m) for n, c in (("dense", dense), ("sparse", sparse)) for m in (1, 2, 5, 10, 50, 100, 500)],
        *[synthetic(f"w08_{n}_skew{s}", (c,) * 6, 10, skew=s) for n, c in (("dense", dense), ("sparse", sparse)) for s in (0, 1, 2, 3)],
        *[synthetic(f"w09_d{d}", (40,) * d, 10) for d in (6, 8, 10)],
        synthetic("w10_d10_c12", (12,) * 10, 10),
        *[synthetic(f"w11_d{d}", (12,) * d, 50) for d in (8, 9, 10, 11)],
        *[synthetic(f"w12_mix{n}", c, 20) for n, c in MIX_CARDS.items()],
        *[synthetic(f"w13_m{m}", (12,) * 10, m) for m in (50, 100, 250)],
        weblog,
        weblog_skew,
        grid8,
        *[grid8.with_(name=f"w15_grid8_m{m}", min_support=m) for m in (2, 5, 10)],
        synthetic("w16_full_d8_c256", (256,) * 8, 1),
        star6,
        docs5,
        talks,
        vectors,
        hosts,
    ]
    return {w.name: w for w in found}


#: Points whose cubes are large: their queries return a digest of every cuboid instead of its cells.
DIGESTED = frozenset(
    [f"w01_full_c{c}" for c in (8, 16, 32, 64)] + ["w02_full_c160", "w16_full_d8_c256", "w10_d10_c12"] + [f"w07_{n}_m{m}" for n in ("dense", "sparse") for m in (1, 2, 5)]
    + [f"w06_sparse_d{d}" for d in (7, 8)] + [f"w11_d{d}" for d in (8, 9, 10, 11)] + [f"w12_mix{n}" for n in MIX_CARDS] + [f"w13_m{m}" for m in (50, 100, 250)] + [f"w15_grid8_m{m}" for m in (2, 5, 10)]
)


def digest(cells: DataFrame, dims: tuple[str, ...]) -> DataFrame:
    """cuboid, cells, rows, most, least, and for every whole-number dim the sum of value * support: every cell of the cube is made and counted."""
    whole = [c for c, t in cells.dtypes if c in dims and t in ("int", "bigint")]
    sums = [F.coalesce(F.sum(F.col(c).cast("bigint") * F.col("support")), F.lit(0)).alias(f"s_{c}") for c in whole]
    return cells.groupBy("cuboid").agg(F.count("*").alias("cells"), F.sum("support").alias("rows"), F.max("support").alias("most"), F.min("support").alias("least"), *sums)


def digest_sql(cube_sql: str, whole: tuple[str, ...]) -> str:
    sums = "".join(f", CAST(COALESCE(SUM(CAST({c} AS BIGINT) * support), 0) AS BIGINT) AS s_{c}" for c in whole)
    return f"SELECT cuboid, COUNT(*) AS cells, CAST(SUM(support) AS BIGINT) AS rows, MAX(support) AS most, MIN(support) AS least{sums} FROM ({cube_sql}) AS c GROUP BY cuboid"
