"""Orders as column expressions.

An order is ``array<int>`` of attribute indices. An object is ``ranks``: the dense
rank of each of its cells among its own cells, null where the cell is missing. Orders only
compare cells of one object, so ranks stand for values of any ordered type (decimals are never
turned into doubles), and a tie is an equal rank.
"""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def ranks(vals: Column, ties: str = "strict") -> Column:
    """Dense ranks of an array of cells. ``ties="by_index"`` breaks ties by attribute index."""
    if ties not in ("strict", "by_index"):
        raise ValueError(f"ties is strict or by_index, not {ties}")
    if ties == "by_index":
        pairs = F.transform(vals, lambda v, i: F.struct(v.alias("v"), i.alias("i")))
        held = F.filter(pairs, lambda p: p["v"].isNotNull())
        return F.transform(
            pairs, lambda p: F.when(p["v"].isNotNull(), F.size(F.filter(held, lambda q: q < p))).cast("int")
        )
    held = F.array_distinct(F.filter(vals, lambda v: v.isNotNull()))
    return F.transform(vals, lambda v: F.when(v.isNotNull(), F.size(F.filter(held, lambda q: q < v))).cast("int"))


def induced_order(rank: Column, attrs: Column) -> Column:
    """The permutation of ``attrs`` in which the object's values rise; null if a cell is missing or two are tied."""
    cells = F.transform(attrs, lambda i: F.struct(F.get(rank, i).alias("r"), i.alias("i")))
    held = F.filter(cells, lambda c: c["r"].isNotNull())
    whole = F.size(F.array_distinct(F.transform(held, lambda c: c["r"]))) == F.size(attrs)
    return F.when(whole, F.transform(F.array_sort(held), lambda c: c["i"]))


def follows(rank: Column, order: Column) -> Column:
    """Whether the object's values strictly rise along the order. One attribute: whether the cell is there."""
    steps = F.sequence(F.lit(1), F.greatest(F.size(order) - 1, F.lit(1)))
    rise = F.forall(
        steps, lambda k: F.coalesce(F.get(rank, F.get(order, k - 1)) < F.get(rank, F.get(order, k)), F.lit(False))
    )
    return F.when(F.size(order) > 1, rise).otherwise(F.get(rank, F.get(order, F.lit(0))).isNotNull())


def lis(values: Column) -> Column:
    """Length of the longest strictly rising subsequence of an ``array<int>``; nulls take no part."""
    held = F.filter(values, lambda v: v.isNotNull())
    tails = F.aggregate(
        held,
        F.expr("cast(array() as array<int>)"),
        lambda t, v: _placed(t, v),
    )
    return F.coalesce(F.size(tails), F.lit(0))


def _placed(tails: Column, v: Column) -> Column:
    """``tails`` after ``v``: it replaces the first tail that isn't smaller, or is appended."""
    at = F.size(F.filter(tails, lambda t: t < v))
    return F.concat(F.slice(tails, F.lit(1), at), F.array(v), F.slice(tails, at + 2, F.greatest(F.size(tails) - at - 1, F.lit(0))))


def lcs_object(rank: Column, order: Column) -> Column:
    """Length of the longest common subsequence of an order and the object's own order on its attributes.

    Both are permutations of one set, so it is the longest rise of the object's ranks along the order.
    """
    return lis(F.transform(order, lambda i: F.get(rank, i)))


def lcs_orders(one: Column, other: Column) -> Column:
    """Length of the longest common subsequence of two orders."""
    shared = F.filter(one, lambda a: F.array_contains(other, a))
    return lis(F.transform(shared, lambda a: F.array_position(other, a).cast("int")))


def lcs_witness(one: Column, other: Column) -> Column:
    """One longest common subsequence of two orders, the lexicographically least of those ending earliest."""
    shared = F.filter(one, lambda a: F.array_contains(other, a))
    empty = F.expr("cast(array() as array<array<int>>)")
    # chains[k]: the best chain of length k + 1, by its last position in the other order
    chains = F.aggregate(
        shared,
        empty,
        lambda chains, a: _longer(chains, a, other),
    )
    return F.coalesce(F.element_at(chains, -1), F.expr("cast(array() as array<int>)"))


def _longer(chains: Column, a: Column, other: Column) -> Column:
    place = F.array_position(other, a)
    at = F.size(F.filter(chains, lambda c: F.array_position(other, F.element_at(c, -1)) < place))
    grown = F.when(at > 0, F.concat(F.get(chains, at - 1), F.array(a))).otherwise(F.array(a))
    return F.concat(
        F.slice(chains, F.lit(1), at), F.array(grown), F.slice(chains, at + 2, F.greatest(F.size(chains) - at - 1, F.lit(0)))
    )


def is_suborder(part: Column, whole: Column) -> Column:
    """Whether ``part`` is a subsequence of ``whole``."""
    return lcs_orders(part, whole) == F.size(part)


def union_attrs(one: Column, other: Column) -> Column:
    return F.array_sort(F.array_union(one, other))


def shown(order: Column, names: list[str]) -> Column:
    """An order as text: names joined by ``>``."""
    return F.array_join(F.transform(order, lambda i: F.get(F.array(*map(F.lit, names)), i)), ">")


def parsed(text: Column, names: list[str]) -> Column:
    """The order that :func:`shown` shows."""
    table = F.array(*map(F.lit, names))
    return F.transform(F.split(text, ">"), lambda a: (F.array_position(table, a) - 1).cast("int"))


def adhesion(n_core: Column, n_union: Column, lcs: Column, length: Column) -> Column:
    """Support of the merged order times the likeness of the two orders: one division of whole numbers."""
    return (n_core * lcs).cast("double") / (n_union * length).cast("double")
