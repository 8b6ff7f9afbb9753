"""Pairs across the components of a bucket, without a row for every pair."""

from __future__ import annotations

from collections.abc import Callable, Iterator

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import by_value, cut

by_value(__name__)

#: Members of a bucket that one task compares with each other, about; and characters of their texts, if they have any.
CHUNK, CHUNK_CHARS = 2_000, 4_000_000
#: Pairs whose texts are compared at once.
PART = 4096


def _dealt(members: DataFrame, payload: list[str], chunk: int, small: int, chars: str | None = None) -> DataFrame:
    """members(block, node, component, payload...) -> the rows of open blocks, once for each square, and ``pack``: the group they are compared in.

    Blocks are compared in squares: a large one is dealt into chunks by hash, and each pair of chunks is one group. So
    the rows that move grow with the members times the chunks of their block, and no task holds more than two chunks.
    Small blocks are packed, many to a group.
    """
    held = F.sum(F.lit(0) if chars is None else F.col(chars).cast("long"))
    counts = members.groupBy("block").agg(F.count(F.lit(1)).alias("k"), F.min("component").alias("c1"), F.max("component").alias("c2"), held.alias("held")).where("c1 <> c2")
    open_ = members.join(counts.select("block", "k", "held"), "block")
    chunks = F.greatest(F.ceil(F.col("k") / chunk), F.ceil(F.col("held") / CHUNK_CHARS)).cast("int")
    mine = F.pmod(F.xxhash64("node"), chunks).cast("int")
    other = F.explode(F.sequence(F.lit(0), chunks - 1))
    # a packed group holds about a chunk of rows, whatever the number of its blocks
    total = cut(open_.withColumn("mine", mine).withColumn("chunks", chunks))
    n, size = total.agg(F.count(F.lit(1)), F.coalesce(F.sum(F.lit(0) if chars is None else F.col(chars).cast("long")), F.lit(0))).first()
    packs = max(1, n // chunk, size // CHUNK_CHARS)
    squares = total.select("*", other.alias("other"))
    low, high = F.least("mine", "other"), F.greatest("mine", "other")
    packed = (F.col("k") <= small) & (F.col("chunks") == 1)
    pack = F.when(packed, F.pmod(F.xxhash64("block"), F.lit(packs))).otherwise(F.xxhash64("block", low, high))
    return squares.select(pack.alias("pack"), packed.alias("packed"), "block", "node", "component", F.when(packed, 0).otherwise(F.when(F.col("mine") == low, 0).otherwise(1)).alias("side"), low.alias("low"), high.alias("high"), *payload)


def _column(table, name: str):
    import pyarrow as pa

    c = table.column(name).combine_chunks()
    return c.flatten().to_numpy().reshape(len(c), -1) if pa.types.is_list(c.type) else c.to_numpy(zero_copy_only=False)


def _compared(table, small: int) -> Iterator[tuple]:
    """The pairs of rows of a group that its squares compare, as two arrays of row numbers, part by part.

    The first parts of a large square are single rows against all others, later ones up to 64 rows.
    """
    import numpy as np

    block, low, high, side = (_column(table, c) for c in ("block", "low", "high", "side"))
    order = np.lexsort((side, high, low, block))
    key = np.stack([block, low, high])[:, order]
    starts = np.flatnonzero(np.r_[True, (key[:, 1:] != key[:, :-1]).any(axis=0)])
    sizes = np.diff(np.r_[starts, len(order)])
    # small blocks: all of one size at once
    for size in np.unique(sizes[sizes <= small]):
        x, y = np.triu_indices(size, 1)
        at = starts[sizes == size]
        for i in range(0, len(at), 1 + 100_000 // max(1, len(x))):
            rows = order[at[i : i + 1 + 100_000 // max(1, len(x)), None] + np.arange(size)]
            keep = (side[rows[:, x]] != side[rows[:, y]]) | (low[rows[:, x]] == high[rows[:, x]])
            yield rows[:, x][keep], rows[:, y][keep]
    for s, n in zip(starts[sizes > small], sizes[sizes > small], strict=True):
        at = order[s : s + n]
        same = low[at[0]] == high[at[0]]
        one, two = (at, at) if same else (at[side[at] == 0], at[side[at] == 1])
        i, wide = 0, 1
        while i < len(one):
            part, rest = one[i : i + wide], two[i:] if same else two
            yield np.repeat(part, len(rest)), np.tile(rest, len(part))
            i, wide = i + wide, min(64, 2 * wide)


def pairs_across(members: DataFrame, payload: list[str], may: Callable, chunk: int = CHUNK, small: int = 32) -> DataFrame:
    """members(block, node, component, payload...) -> distinct (a, b): pairs of one block, of different components, that ``may`` link.

    ``may(one, two)`` gets the payload of as many pairs, as dictionaries of NumPy arrays (an array column has a second
    axis), and tells for each pair whether it may be a link. Only pairs that may be links become rows.
    """
    import pyarrow as pa

    def run(table: pa.Table) -> pa.Table:
        import numpy as np

        node, comp = _column(table, "node"), _column(table, "component")
        held = {c: _column(table, c) for c in payload}
        found: list = [np.empty((2, 0), np.int64)]
        for x, y in _compared(table, small):
            differ = comp[x] != comp[y]
            x, y = x[differ], y[differ]
            ok = may({c: v[x] for c, v in held.items()}, {c: v[y] for c, v in held.items()})
            x, y = node[x[ok]], node[y[ok]]
            found.append(np.unique(np.stack([np.minimum(x, y), np.maximum(x, y)]), axis=1))
        pairs = np.unique(np.concatenate(found, axis=1), axis=1)
        return pa.table({"a": pa.array(pairs[0], pa.int64()), "b": pa.array(pairs[1], pa.int64())})

    return _dealt(members, payload, chunk, small).groupBy("pack").applyInArrow(run, "a long, b long").distinct()


def with_partners(members: DataFrame, payload: list[str], may: Callable, chunk: int = CHUNK, small: int = 32) -> DataFrame:
    """members(block, node, component, payload...) -> distinct rows of members that ``may`` link with one of their block and of another component.

    ``may`` as in ``pairs_across``. No group makes more rows than it holds.
    """
    import pyarrow as pa

    names = ["block", "node", "component", *payload]
    dealt = _dealt(members, payload, chunk, small)
    kinds = dealt.select(*names).schema

    def run(table: pa.Table) -> pa.Table:
        import numpy as np

        comp = _column(table, "component")
        held = {c: _column(table, c) for c in payload}
        has = np.zeros(len(comp), bool)
        for x, y in _compared(table, small):
            # of a row and its partner nothing more need be known
            todo = (comp[x] != comp[y]) & ~(has[x] & has[y])
            x, y = x[todo], y[todo]
            ok = may({c: v[x] for c, v in held.items()}, {c: v[y] for c, v in held.items()})
            has[x[ok]] = has[y[ok]] = True
        return table.select(names).filter(pa.array(has))

    return dealt.groupBy("pack").applyInArrow(run, kinds).dropDuplicates(["block", "node"])


def links_across(members: DataFrame, payload: list[str], text: str, chars: str, prepared: Callable, linked: Callable, chunk: int = CHUNK, small: int = 32) -> DataFrame:
    """members(block, node, component, text, payload...) -> distinct (a, b): links that join all components which links within blocks join.

    ``prepared(held, texts)`` gets the nodes, payload and texts of a group and makes ``may(x, y)``, which tells of as many
    pairs of row numbers which may be links; ``linked(one, two)`` gets two lists of texts and tells which are. Pairs that earlier
    links of the group have joined are not compared again, and only links that join two components become rows: so a
    group makes fewer rows than it holds, however many of its pairs are links. ``chars`` is a column with the length of
    the text (also of the payload).
    """
    import pyarrow as pa

    dealt = _dealt(members, [*payload, text], chunk, small, chars)

    def run(table: pa.Table) -> pa.Table:
        import numpy as np

        node, texts = _column(table, "node"), table.column(text).to_pylist()
        may = prepared({c: _column(table, c) for c in ("node", *payload)}, texts)
        labels, comp = np.unique(_column(table, "component"), return_inverse=True)
        parent = np.arange(len(labels))
        found: list[tuple[int, int]] = []

        def root(i: int) -> int:
            while parent[i] != i:
                i = parent[i]
            return i

        sizes, held = np.array([len(x) for x in texts]), [np.empty((2, 0), np.int64)]

        def compare() -> None:
            # pairs of like length together, whatever their blocks: a batch costs as much as its longest text has columns
            x, y = np.concatenate(held, axis=1)
            x, y = np.take([x, y], np.argsort(np.maximum(sizes[x], sizes[y]), kind="stable"), axis=1)
            held.clear()
            held.append(np.empty((2, 0), np.int64))
            # parts of so many pairs: what one part joins, the next need not compare
            for i in range(0, len(x), PART):
                todo = parent[comp[x[i : i + PART]]] != parent[comp[y[i : i + PART]]]
                one, two = x[i : i + PART][todo], y[i : i + PART][todo]
                ok = linked([texts[j] for j in one], [texts[j] for j in two])
                for a, b in zip(one[ok].tolist(), two[ok].tolist(), strict=True):
                    p, q = root(comp[a]), root(comp[b])
                    if p != q:
                        parent[max(p, q)] = min(p, q)
                        found.append((min(node[a], node[b]), max(node[a], node[b])))
                while (parent[parent] != parent).any():
                    parent[:] = parent[parent]

        for x, y in _compared(table, small):
            todo = parent[comp[x]] != parent[comp[y]]
            x, y = x[todo], y[todo]
            ok = may(x, y)
            held.append(np.stack([x[ok], y[ok]]))
            # a few pairs wait for more
            if sum(v.shape[1] for v in held) >= 4 * PART:
                compare()
        compare()
        return pa.table({"a": pa.array([a for a, _ in found], pa.int64()), "b": pa.array([b for _, b in found], pa.int64())})

    return dealt.groupBy("pack").applyInArrow(run, "a long, b long").distinct()
