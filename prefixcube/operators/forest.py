"""One tree for each leading dim: suffix relations, heavy leading values, placement.

The rows of a root (a tree, or a refined part of one) and of one leading value
stay in one partition, so every support is whole.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.measures import Partial, merged
from ..plans.lattice import Node, kept_of, mask_of
from ..spec import CubeSpec
from .base import base_cuboid
from .order import Statistics

#: root: rolled-up dims of the root * 64 + how many leading dims are pinned; lead: hash of the pinned and the leading value.
TAGS = ("root", "lead")
#: A leading value with fewer rows than this is not worth refining.
LEAST_HEAVY = 20_000
#: Even shares of a partition beyond which a leading value is refined where nothing is said.
HEAVY_SHARES = 4


def root_code(kept: tuple[int, ...], pinned: int, d: int) -> int:
    return mask_of(kept, d) * 64 + pinned


def root_node(code: int, d: int) -> Node:
    return Node(kept_of(code >> 6, d), code & 63, code & 63)


def suffixes(df: DataFrame, spec: CubeSpec, parts: list[Partial]) -> DataFrame:
    """T^1 .. T^d as one relation: root, lead, dims, n, partials; each merged over all rows and not pruned.

    The base relation is T^1.  The others come from it by one aggregate over
    grouping sets, merged where the base lies and again after one exchange, so
    what travels to its place is the sum of the T^j, not d copies of the base.
    """
    dims, d = spec.dims, len(spec.dims)
    base = base_cuboid(df, spec)
    types = dict(base.dtypes)
    first = tagged(base, 0, dims, types, parts)
    if d == 1:
        return first
    sets = base.groupingSets([list(dims[j:]) for j in range(1, d)], *dims[1:])
    found = sets.agg(F.grouping_id().alias("_mask"), F.sum("n").alias("n"), *[merged(p) for p in parts])
    lead = F.lit(None).cast("bigint")
    for j in range(1, d):
        lead = F.when(F.col("_mask") == mask_of(tuple(range(j - 1, d - 1)), d - 1), F.xxhash64(F.col(dims[j]))).otherwise(lead)
    root = (F.col("_mask") + F.lit(1 << (d - 1)).cast("bigint")) * 64
    others = found.select(root.alias("root"), lead.alias("lead"), F.lit(None).cast(types[dims[0]]).alias(dims[0]), *dims[1:], "n", *[p.name for p in parts])
    return first.unionByName(others)


def suffix_relations(base: DataFrame, dims: tuple[str, ...], parts: list[Partial]) -> Iterator[DataFrame]:
    """T^1 .. T^d: without the first dims one after another, merged and not pruned, each from the one before."""
    yield base
    for j in range(1, len(dims)):
        base = base.groupBy(*dims[j:]).agg(F.sum("n").alias("n"), *[merged(p) for p in parts])
        yield base


def _blank(dims: tuple[str, ...], types: dict[str, str], keep: tuple[int, ...]) -> list[Column]:
    return [F.col(c).alias(c) if i in keep else F.lit(None).cast(types[c]).alias(c) for i, c in enumerate(dims)]


def tagged(relation: DataFrame, tree: int, dims: tuple[str, ...], types: dict[str, str], parts: list[Partial]) -> DataFrame:
    """A suffix relation with its tags and all dim columns."""
    keep = tuple(range(tree, len(dims)))
    code = F.lit(root_code(keep, 0, len(dims))).cast("bigint")
    return relation.select(code.alias("root"), F.xxhash64(F.col(dims[tree])).alias("lead"), *_blank(dims, types, keep), "n", *[p.name for p in parts])


def raw_suffixes(base: DataFrame, dims: tuple[str, ...], parts: list[Partial]) -> DataFrame:
    """The same without merging, d rows for each base row: what a method without top-down aggregation works on."""
    types, d = dict(base.dtypes), len(dims)
    rows = [F.struct(F.lit(root_code(tuple(range(j, d)), 0, d)).cast("bigint").alias("root"), F.xxhash64(F.col(dims[j])).alias("lead"), *_blank(dims, types, tuple(range(j, d)))) for j in range(d)]
    return base.select(F.inline(F.array(*rows)), "n", *[p.name for p in parts])


def heavy_groups(rows: DataFrame, threshold: int) -> DataFrame:
    """root, lead of the groups with more than ``threshold`` rows; of N rows fewer than N / threshold, which bounds what is broadcast."""
    return rows.groupBy(*TAGS).agg(F.count("*").alias("rows_")).where(F.col("rows_") > threshold).select(*TAGS)


def expected_heavy(seen: Statistics, dims: tuple[str, ...], num_partitions: int) -> list[tuple[int, int]]:
    """(root, lead) of the groups that are expected to exceed ``HEAVY_SHARES`` times a partition's even share of the forest.

    A leading value's rows in its tree are at most its support, and at most the
    combinations of the dims after it.  Fewer than ``num_partitions`` values of
    a dim can be that frequent.
    """
    d, most, forest_rows, bound = len(dims), 1, 0, []
    for c in reversed(dims):
        bound.insert(0, most)
        most *= max(1, seen.sizes[c])
        forest_rows += min(seen.rows, most)
    share = max(LEAST_HEAVY, -(-forest_rows * HEAVY_SHARES // num_partitions))
    return [(root_code(tuple(range(j, d)), 0, d), h) for j, c in enumerate(dims) for h, uses in seen.frequent[c] if min(uses, bound[j]) > share]


def marked(rows: DataFrame, groups: DataFrame) -> DataFrame:
    """``rows`` with ``heavy_``: is its group one of ``groups``, a broadcast of checked size."""
    return rows.join(F.broadcast(groups.withColumn("heavy_", F.lit(True))), list(TAGS), "left").withColumn("heavy_", F.coalesce("heavy_", F.lit(False)))


def kept_up_to(mask: Column, g: int, d: int) -> Column:
    """How many dims up to g are kept."""
    return F.bit_count(F.shiftright(F.bitwise_not(mask).bitwiseAND(F.lit((1 << d) - 1)), d - 1 - g))


def refine(rows: DataFrame, dims: tuple[str, ...], parts: list[Partial], groups: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(rows ready for the exchange, rows of the heavy ``groups``, whose own cells must be made from them).

    A heavy group is split: for every later dim k its rows become a root that
    pins the leading value and keeps k and the dims after k, placed by the
    value of k as well.  These rows are merged before they travel on.
    """
    d, types = len(dims), dict(rows.dtypes)
    others = ["n", *[p.name for p in parts]]
    all_ = marked(rows, groups)
    light, heavy = all_.where(~F.col("heavy_")).drop("heavy_"), all_.where("heavy_").drop("heavy_")
    mask, pinned = F.shiftright("root", 6), F.col("root").bitwiseAND(F.lit(63))
    ranks = [kept_up_to(mask, i, d) for i in range(d)]
    kept = [mask.bitwiseAND(F.lit(1 << (d - 1 - i))) == 0 for i in range(d)]
    split = []
    for k in range(1, d):
        gone, columns = F.lit(0).cast("bigint"), []
        for i, c in enumerate(dims):
            if i < k:
                stays = ranks[i] <= pinned + 1
                gone = gone + F.when(kept[i] & ~stays, F.lit(1 << (d - 1 - i)).cast("bigint")).otherwise(F.lit(0).cast("bigint"))
                columns.append(F.when(stays, F.col(c)).otherwise(F.lit(None).cast(types[c])).alias(c))
            else:
                columns.append(F.col(c).alias(c))
        split.append(F.struct((kept[k] & (ranks[k] > pinned + 1)).alias("on_"), ((mask + gone) * 64 + pinned + 1).alias("root"), F.xxhash64("lead", F.lit(k), F.col(dims[k])).alias("lead"), *columns))
    if not split:
        return rows, rows.where("false")
    roots = heavy.select(F.inline(F.filter(F.array(*split), lambda x: x["on_"])), *others).drop("on_")
    roots = roots.groupBy(*TAGS, *dims).agg(F.sum("n").alias("n"), *[merged(p) for p in parts])
    return light.unionByName(roots), heavy


def heavy_cells(heavy: DataFrame, dims: tuple[str, ...], parts: list[Partial], min_support: int) -> DataFrame:
    """The cells of refined groups that end with the leading dim, in internal form."""
    d, mask, pinned = len(dims), F.shiftright("root", 6), F.col("root").bitwiseAND(F.lit(63))
    cuboid, keys = F.lit(0).cast("bigint"), []
    for i, c in enumerate(dims):
        bit = F.lit(1 << (d - 1 - i)).cast("bigint")
        on = (mask.bitwiseAND(bit) == 0) & (kept_up_to(mask, i, d) <= pinned + 1)
        cuboid = cuboid + F.when(on, F.lit(0).cast("bigint")).otherwise(bit)
        keys.append(F.when(on, F.col(c)).alias(c))
    named = heavy.select(cuboid.alias("cuboid"), *keys, "n", *[p.name for p in parts])
    found = named.groupBy("cuboid", *dims).agg(F.sum("n").alias("support"), *[merged(p) for p in parts])
    return found.where(F.col("support") >= min_support).select("cuboid", *dims, "support", *[p.name for p in parts])


def exchange(rows: DataFrame, num_partitions: int, mode: str = "hash") -> DataFrame:
    """One shuffle that puts rows of a group together, spread by hash or by range."""
    if mode == "hash":
        return rows.repartition(num_partitions, *TAGS)
    if mode == "range":
        return rows.repartitionByRange(num_partitions, *TAGS)
    raise ValueError("exchange is hash or range")


@dataclass(frozen=True)
class Placement:
    """How the forest is placed.

    ``parallel``: ``single`` moves all trees by one exchange, ``per_tree`` makes
    each suffix relation from the one before and moves it by its own, ``local``
    computes in one partition.  ``heavy_threshold``: rows of a group beyond
    which it is refined, counted in the forest (default: expected by ``seen``
    beyond four even shares of a partition; 0: never); ``refinements``: how often.
    """

    num_partitions: int
    parallel: str = "single"
    exchange: str = "hash"
    heavy_threshold: int | None = None
    refinements: int = 1
    seen: Statistics | None = None


def placed(df: DataFrame, spec: CubeSpec, parts: list[Partial], how: Placement) -> tuple[list[DataFrame], DataFrame | None]:
    """(placed rows: one relation, or one for each tree; cells of refined groups, if any can be)."""
    dims, p = spec.dims, how.num_partitions
    if how.parallel == "per_tree":
        base = base_cuboid(df, spec)
        types = dict(base.dtypes)
        return [exchange(tagged(t, j, dims, types, parts), p, how.exchange) for j, t in enumerate(suffix_relations(base, dims, parts))], None
    rows, cells = suffixes(df, spec, parts), None
    if how.parallel == "local":
        return [rows.coalesce(1)], None
    if how.parallel != "single":
        raise ValueError("parallel is single, per_tree or local")
    if len(dims) == 1 or how.heavy_threshold == 0 or how.heavy_threshold is None and how.seen is None:
        return [exchange(rows, p, how.exchange)], None
    threshold = how.heavy_threshold
    for _ in range(how.refinements):
        if threshold is not None:
            groups = heavy_groups(rows, threshold)
        else:
            found = expected_heavy(how.seen, dims, p)
            if not found:
                break
            groups = df.sparkSession.createDataFrame(found, "root long, lead long")
            threshold = max(LEAST_HEAVY, how.seen.rows * HEAVY_SHARES // p)  # of what is split once, groups are counted
        rows, heavy = refine(rows, dims, parts, groups)
        own = heavy_cells(heavy, dims, parts, spec.min_support)
        cells = own if cells is None else cells.unionByName(own)
    return [exchange(rows, p, how.exchange)], cells
