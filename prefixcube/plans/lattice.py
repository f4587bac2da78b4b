"""The sweep tree and forest, in plain integers.

Dims are numbered from 0 on the left.  A mask has a bit for every dim that is
rolled up, the leftmost dim in the highest bit, as ``grouping_id`` counts.  A
node is the tuple of dims that it keeps and the length of its fixed prefix:
cells of those prefixes exist already, so it makes the longer ones only.
"""

from __future__ import annotations

import math
import random
from collections.abc import Iterator
from dataclasses import dataclass
from itertools import permutations

from pyspark.sql import DataFrame, SparkSession


@dataclass(frozen=True)
class Node:
    """``root``: dims of the root that no cell below may lose (1 in a refined tree, else 0)."""

    kept: tuple[int, ...]
    fixed: int = 0
    root: int = 0

    def slots(self) -> range:
        """Prefix lengths after which the next dim can be dropped.

        Dropping the last dim would give a prefix of the chain, so it is left
        out; so is dropping the leading dim of a root, which starts another tree.
        """
        return range(max(self.fixed, self.root + 1), len(self.kept) - 1)

    def child(self, slot: int) -> Node:
        return Node(self.kept[:slot] + self.kept[slot + 1 :], slot, self.root)

    def chain(self) -> list[tuple[int, ...]]:
        """The group-bys that the node makes, finest first."""
        return [self.kept[:n] for n in range(len(self.kept), self.fixed, -1)]


def mask_of(kept: tuple[int, ...], d: int) -> int:
    """grouping_id of the group-by that keeps these dims."""
    return (1 << d) - 1 - sum(1 << (d - 1 - i) for i in kept)


def kept_of(mask: int, d: int) -> tuple[int, ...]:
    return tuple(i for i in range(d) if not mask >> (d - 1 - i) & 1)


def root(tree: int, d: int) -> Node:
    """Tree ``tree`` makes all group-bys whose first dim is ``tree``."""
    return Node(tuple(range(tree, d)))


def walk(node: Node) -> Iterator[Node]:
    yield node
    for slot in node.slots():
        yield from walk(node.child(slot))


def forest(d: int) -> list[list[Node]]:
    return [list(walk(root(j, d))) for j in range(d)]


def rounds(d: int) -> int:
    """Rounds that are enough for every tree: a child has one dim less and ends with two."""
    return max(1, d - 1)


def counts(d: int) -> dict[str, int]:
    """Group-bys, operator calls, and the fewest chains that cover the lattice."""
    return {"group_bys": 2**d - 1, "calls": 2 ** (d - 1), "trees": d, "min_chains": math.comb(d, d // 2)}


def chains(d: int) -> list[list[tuple[int, ...]]]:
    """A cover of the non-empty group-bys with the fewest chains.

    Every subset is read as brackets (kept: closing, dropped: opening); subsets
    with the same matched pairs form one chain, which opens its unmatched
    positions from the left.  Chains are returned coarsest first, each
    extending the dim order of the one before.
    """
    found = []
    for mask in range(1 << d):
        kept, stack, matched = [i for i in range(d) if mask >> i & 1], [], set()
        for i in range(d):
            if mask >> i & 1:
                if stack:
                    matched |= {stack.pop(), i}
            else:
                stack.append(i)
        free = [i for i in range(d) if i not in matched]
        if not any(i in free for i in kept):  # the least member of its chain
            order = kept + free
            found.append([tuple(order[:n]) for n in range(max(1, len(kept)), len(order) + 1)])
    return [c for c in found if c]


#: Dim orders that are tried for a chain cover.
MOST_ORDERS = 720


def chain_cost(cover: list[list[tuple[int, ...]]], sizes: list[int], rows: int) -> float:
    """Estimated rows that the chains aggregate: all rows once for each chain, and what each chain hands down."""
    return sum(rows + sum(min(rows, math.prod(sizes[i] for i in kept)) for kept in chain[1:]) for chain in cover)


def sized_chains(sizes: list[int], rows: int) -> list[list[tuple[int, ...]]]:
    """The cover of fewest chains, over the dim orders tried, that aggregates the fewest rows by estimate.

    Renaming dims turns one bracket cover into another with as many chains; all
    orders are tried up to six dims, else a fixed random choice of them.  A
    group-by is estimated at the product of its cardinalities, at most ``rows``.
    """
    d = len(sizes)
    cover = chains(d)
    if math.factorial(d) <= MOST_ORDERS:
        orders = [list(o) for o in permutations(range(d))]
    else:
        draw, ranked = random.Random(d), sorted(range(d), key=lambda i: -sizes[i])
        orders = [list(range(d)), ranked, ranked[::-1], *(draw.sample(range(d), d) for _ in range(MOST_ORDERS >> max(0, d - 6)))]
    renamed = ([[tuple(o[i] for i in kept) for kept in chain] for chain in cover] for o in orders)
    return min(renamed, key=lambda c: chain_cost(c, sizes, rows))


def subtrees(d: int, tasks: int) -> list[tuple[tuple[int, ...], int]]:
    """Split the lattice into about ``tasks`` parts of a bottom-up tree.

    A part is (prefix dims, first free dim): all group-bys that extend the
    prefix by dims from the first free one on, the prefix itself included.  The
    largest part is halved again and again: with its next dim, and without.
    """
    parts: list[tuple[tuple[int, ...], int]] = [((), 0)]
    while len(parts) < tasks:
        size = max(parts, key=lambda p: d - p[1])
        if d - size[1] < 1:
            break
        parts.remove(size)
        prefix, free = size
        parts += [((*prefix, free), free + 1), (prefix, free + 1)]
    return parts


def explain_tree(dims: tuple[str, ...]) -> str:
    """The forest as text: each call with its chain, its fixed prefix underlined by brackets."""
    lines = []
    for j, nodes in enumerate(forest(len(dims))):
        lines.append(f"tree {j}: leading dim {dims[j]}, {2 ** (len(dims) - j - 1)} group-bys in {len(nodes)} calls")

        def show(node: Node, depth: int) -> None:
            names = [dims[i] for i in node.kept]
            head = f"[{','.join(names[: node.fixed])}]" if node.fixed else ""
            lines.append("  " * (depth + 1) + head + ",".join(names[node.fixed :]) + f"  makes {len(node.chain())}")
            for slot in node.slots():
                show(node.child(slot), depth + 1)

        show(root(j, len(dims)), 0)
    return "\n".join(lines)


def tree_df(spark: SparkSession, d: int) -> DataFrame:
    """call, tree, cuboid, level: which operator call makes which group-by."""
    data, call = [], 0
    for j, nodes in enumerate(forest(d)):
        for node in nodes:
            data += [(call, j, mask_of(g, d), len(g)) for g in node.chain()]
            call += 1
    return spark.createDataFrame(data, "call int, tree int, cuboid long, level int")
