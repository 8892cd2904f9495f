"""Counts of the pair index by blocks of vertices: a task holds the arcs around its block and counts in memory.

Nothing but those arcs is shuffled: balls, regions, wedges and occurrences, which outnumber them by far, never leave the
task. Any split into blocks gives the same rows; where near ids are near in the graph, a block's surroundings are small.
"""

from __future__ import annotations

from itertools import permutations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from sgmatch.operators.graph import LabeledGraph
from sgmatch.plans.query import CATALOGUE
from sgmatch.session import stored

#: Vertices of a block, at most about; region members that a task looks at together; rows of an occurrence's growth, at
#: most about.
BLOCK_VERTICES, MEMBERS, GROWTH = 8192, 1 << 16, 1 << 21


def surroundings(k: int, reach: int, region: str) -> int:
    """Hops from a vertex within which the arcs of all vertices decide on its pairs' regions."""
    if region == "union":
        return reach + k
    return max(reach, k, *(min(reach + i, 2 * k - 1 - i) for i in range(k)))


def _blocks(sources: DataFrame) -> tuple[DataFrame, int]:
    """``sources`` with a block of near ids."""
    n = sources.count()
    blocks = max(1, -(-n // BLOCK_VERTICES), min(8, n // 256))
    return sources.repartitionByRange(blocks, "vid").withColumn("block", F.spark_partition_id()), blocks


def blocks_around(g: LabeledGraph, k: int, reach: int, labels: list[str] | None = None, pairs: DataFrame | None = None, region: str = "intersection") -> tuple[DataFrame, int]:
    """The arcs around each block of vertices that pairs are asked of, and the number of blocks."""
    sources = g.vertices.select("vid") if labels is None else g.vertices.where(F.col("vlabel").isin(labels)).select("vid")
    if pairs is None:
        sources = sources.withColumn("partners", F.lit(None).cast("array<long>"))
    else:
        asked = pairs.groupBy(F.col("a").alias("vid")).agg(F.collect_set("b").alias("partners"))
        sources = asked if labels is None else asked.join(sources, "vid", "left_semi")
    sources, blocks = _blocks(sources)
    sources = stored(sources)
    arcs = g.links()
    near = sources.select("block", "vid")
    for _ in range(surroundings(k, reach, region)):
        near = stored(near.union(near.join(arcs, near["vid"] == arcs["a"]).select("block", F.col("b").alias("vid"))).distinct())  # else each round plans all before twice
    adjacency = g.vertices.join(g.adjacency(), "vid", "full_outer")
    rows = near.join(adjacency, "vid").join(sources.withColumn("source", F.lit(True)), ["block", "vid"], "left")
    rows = rows.select("block", "vid", "vlabel", "nbrs", "partners", F.coalesce("source", F.lit(False)).alias("source"))
    return rows, blocks


def pair_counts(g: LabeledGraph, k: int, reach: int, shapes, labels: list[str] | None = None, pairs: DataFrame | None = None, region: str = "intersection", beyond: int = 0, strategy: str = "pair", around: tuple[DataFrame, int] | None = None) -> DataFrame:
    """(a, b, dist, label_a, label_b, one column per shape), a < b, of all pairs within the reach and farther than
    ``beyond``, of both labels in ``labels`` and in ``pairs``, where these are given. ``strategy``: pair counts each
    region by itself, occurrence looks up the pairs of each occurrence, incremental steps along edges. ``around``: the
    ``blocks_around`` of the same arguments, where they are there already."""
    rows, blocks = around or blocks_around(g, k, reach, labels, pairs, region)
    schema = ", ".join(["a long", "b long", "dist byte", "label_a string", "label_b string", *(f"{s} long" for s in shapes)])
    return rows.repartition(blocks, "block").groupBy("block").applyInPandas(_counter(k, reach, tuple(shapes), None if labels is None else frozenset(labels), region, beyond, strategy, MEMBERS, GROWTH), schema)


def _runs(starts, lengths):
    """The positions start, start + 1, ... of each run, one after the other."""
    total = int(lengths.sum())
    before = np.cumsum(lengths) - lengths
    return np.arange(total) + np.repeat(starts - before, lengths)


def _find(keys, wanted):
    """Position of each wanted key among sorted keys, and whether it is there."""
    if not len(keys):
        return np.zeros(len(wanted), np.int64), np.zeros(len(wanted), bool)
    at = np.minimum(np.searchsorted(keys, wanted), len(keys) - 1)
    return at, keys[at] == wanted


def _sorted_unique(x):
    x = np.sort(x)
    return x[np.r_[True, x[1:] != x[:-1]]] if len(x) else x


def _balls(starts, first, ends, n: int, hops: int, growth: int) -> tuple[np.ndarray, np.ndarray]:
    """Sorted keys start * n + member of all members within the hops, the starts too, and their distances. As many starts
    at once as have about so many arcs in their last step."""
    starts = np.sort(starts)
    degree = np.diff(first)
    reach = degree.astype(np.float64)
    for _ in range(hops - 1):
        reach = np.minimum(_per_tail(reach, first, ends) + degree, len(ends))
    work = np.cumsum(reach[starts])
    cuts = np.unique(np.r_[0, np.searchsorted(work, np.arange(growth, work[-1], growth)), len(starts)]) if len(starts) else [0, 0]
    known, dist = zip(*(_balls_of(starts[lo:hi], first, ends, n, hops) for lo, hi in zip(cuts[:-1], cuts[1:])))
    return np.concatenate(known), np.concatenate(dist)


def _per_tail(values, first, ends):
    """The sum of the values of each vertex's neighbours."""
    total = np.zeros(len(first) - 1, values.dtype)
    some = np.flatnonzero(np.diff(first))
    if len(some):
        total[some] = np.add.reduceat(values[ends], first[some])
    return total


def _balls_of(starts, first, ends, n: int, hops: int) -> tuple[np.ndarray, np.ndarray]:
    known = level = starts * n + starts
    dist = np.zeros(len(known), np.int8)
    for d in range(1, hops + 1):
        v = level % n
        degree = first[v + 1] - first[v]
        level = _sorted_unique(np.repeat(level - v, degree) + ends[_runs(first[v], degree)])
        level = level[~_find(known, level)[1]]
        known, dist = np.concatenate([known, level]), np.concatenate([dist, np.full(len(level), d, np.int8)])
        order = np.argsort(known, kind="stable")
        known, dist = known[order], dist[order]
    return known, dist


def _choose(n, r: int):
    out = np.ones_like(n)
    for i in range(r):
        out = out * (n - i)
    return np.where(n >= r, out, 0) // int(np.prod(range(1, r + 1)))


def _shape_counts(pair, n_pairs: int, tail, head, shapes) -> dict[str, np.ndarray]:
    """Occurrences of each shape in each pair's region by the closed forms of ``shapes.shape_counts``. ``pair``: the pair
    of each member; ``tail``, ``head``: arcs between members, both directions, in the order of their tails."""
    def add(at, values):
        out = np.zeros(n_pairs, np.int64)
        if len(at):
            at, values = pair[at], np.asarray(values, np.int64)
            order = np.argsort(at, kind="stable") if np.any(at[1:] < at[:-1]) else slice(None)
            at, values = at[order], values[order]
            start = np.flatnonzero(np.r_[True, at[1:] != at[:-1]])
            out[at[start]] = np.add.reduceat(values, start)
        return out

    members, n = np.arange(len(pair)), max(1, len(pair))
    d = np.bincount(tail, minlength=len(pair)).astype(np.int64)
    out = {s: add(members, _choose(d, int(s[-1]))) for s in ("star3", "star4") if s in shapes}
    if not set(shapes) - {"star3", "star4"}:
        return out
    # wedges: each arc with the later arcs of the same tail
    last = np.cumsum(d)[tail] if len(tail) else np.zeros(0, np.int64)
    here = np.arange(len(tail))
    more = last - here - 1
    u, w = np.repeat(head, more), head[_runs(here + 1, more)]
    wedge = np.sort(np.minimum(u, w) * n + np.maximum(u, w))
    start = np.flatnonzero(np.r_[True, wedge[1:] != wedge[:-1]]) if len(wedge) else np.zeros(0, np.int64)
    ends, c = wedge[start], np.diff(np.r_[start, len(wedge)])
    if "cycle4" in shapes:
        out["cycle4"] = add(ends // n, _choose(c, 2)) // 2
    if not set(shapes) - {"star3", "star4", "cycle4"}:
        return out
    key = np.minimum(tail, head) * n + np.maximum(tail, head)
    at, there = _find(ends, key)
    both = np.zeros(len(tail), np.int64)
    both[there] = c[at[there]]
    dx, dy = d[tail], d[head]
    flat = {
        "triangle": lambda: add(tail, both) // 6,
        "path3": lambda: add(tail, (dx - 1) * (dy - 1) - both) // 2,
        "paw": lambda: add(tail, both * (dx - 2)) // 2,
        "fork": lambda: add(tail, (dy - 1 - both) * _choose(dx - 1, 2) + both * _choose(dx - 2, 2)),
    }
    out |= {s: f() for s, f in flat.items() if s in shapes}
    if "path4" in shapes:
        linked = _find(np.sort(key), ends)[1].astype(np.int64)
        du, dw = d[ends // n], d[ends % n]
        out["path4"] = add(ends // n, c * ((du - 1 - linked) * (dw - 1 - linked) - (c - 1)))
    return out


#: How many steps to a neighbour's neighbour take as long as one multiplication of a row by a matrix has factors.
DENSE = 1600


def _common(rows, first, ends, growth: int) -> tuple[np.ndarray, int]:
    """For each of the rows the sum of the neighbours it has in common with each of its neighbours; and, over all rows u
    and other vertices w, the number of pairs of neighbours that u and w have in common. By products of tiles of the
    adjacency matrix where it is dense, else by listing the steps of a few rows at once."""
    n, degree, q = len(first) - 1, np.diff(first), 0
    steps, linked = _per_tail(degree, first, ends)[rows], np.zeros(len(rows), np.int64)
    if DENSE * int(steps.sum()) > len(rows) * n * n:
        tile, whole = max(64, min(1024, (1 << 22) // n)), len(rows) == n

        def dense(some):
            out = np.zeros((len(some), n), np.float32)  # whole numbers up to 2**24 are exact
            out[np.repeat(np.arange(len(some)), degree[some]), ends[_runs(first[some], degree[some])]] = 1
            return out

        for lo in range(0, len(rows), tile):
            these = dense(rows[lo : lo + tile])
            for at in range(lo if whole else 0, n, tile):
                mirrored = whole and at > lo
                c = these @ (these if whole and at == lo else dense(np.arange(at, min(n, at + tile)))).T
                near = c * these[:, at : at + tile]
                linked[lo : lo + tile] += near.sum(axis=1, dtype=np.float64).astype(np.int64)
                if mirrored:
                    linked[at : at + tile] += near.sum(axis=0, dtype=np.float64).astype(np.int64)
                c = c.astype(np.int64).ravel()
                q += int(c @ c - c.sum()) // 2 * (1 + mirrored)
        return linked, q - int(_choose(degree[rows], 2).sum())
    work = np.cumsum(steps)
    cuts = np.unique(np.r_[0, np.searchsorted(work, np.arange(growth, work[-1], growth)), len(rows)]) if len(rows) else [0]
    for lo, hi in zip(cuts[:-1], cuts[1:]):
        some = rows[lo:hi]
        who, mid = np.repeat(np.arange(hi - lo), degree[some]), ends[_runs(first[some], degree[some])]
        key = np.sort(np.repeat(who, degree[mid]) * n + ends[_runs(first[mid], degree[mid])])
        start = np.flatnonzero(np.r_[True, key[1:] != key[:-1]]) if len(key) else np.zeros(0, np.int64)
        pair, c = key[start], np.diff(np.r_[start, len(key)])
        q += int(_choose(c[pair % n != some[pair // n]], 2).sum())
        at, there = _find(pair, who * n + mid)
        linked[lo:hi] = np.bincount(who[there], weights=c[at[there]], minlength=hi - lo).astype(np.int64)
    return linked, q


def _large_region(members, first, ends, shapes, growth: int) -> dict[str, int]:
    """What ``_shape_counts`` says of one region, without listing its wedges: all closed forms hang on degrees, on ``t``, the
    common neighbours along each vertex's arcs, and on ``q``, the pairs of common neighbours of each two vertices."""
    place = np.full(len(first) - 1, -1, np.int64)
    place[members] = np.arange(len(members))
    work = np.cumsum(first[members + 1] - first[members])
    cuts = np.unique(np.r_[0, np.searchsorted(work, np.arange(growth, work[-1], growth)), len(members)])
    heads, d = [], []
    for lo, hi in zip(cuts[:-1], cuts[1:]):
        some = members[lo:hi]
        size = first[some + 1] - first[some]
        at = place[ends[_runs(first[some], size)]]
        d.append(np.bincount(np.repeat(np.arange(hi - lo), size)[at >= 0], minlength=hi - lo))
        heads.append(at[at >= 0].astype(np.int32))
    ends, d = np.concatenate(heads), np.concatenate(d)
    del heads
    first = np.r_[0, np.cumsum(d)]
    out = {s: int(_choose(d, int(s[-1])).sum()) for s in ("star3", "star4") if s in shapes}
    if not set(shapes) - {"star3", "star4"}:
        return out
    t, q = _common(np.arange(len(members)), first, ends, growth)
    steps, x = _per_tail(d, first, ends), d - 1  # q has each two vertices twice
    flat = {
        "cycle4": lambda: q // 4,
        "triangle": lambda: t.sum() // 6,
        "path3": lambda: ((x * (steps - d)).sum() - t.sum()) // 2,
        "paw": lambda: (t * (d - 2)).sum() // 2,
        "fork": lambda: (_choose(x, 2) * (steps - d - t) + t * _choose(d - 2, 2)).sum(),
        "path4": lambda: ((steps - d) ** 2 - _per_tail(x * x, first, ends)).sum() // 2 + (t.sum() - 2 * (x * t).sum()) // 2 - q,
    }
    return out | {s: int(f()) for s, f in flat.items() if s in shapes}


#: Large regions whose counts are kept for the next pairs with the same.
KEPT_REGIONS = 64


def _by_region(a, b, ball, n: int, first, ends, shapes, region: str, members: int, growth: int) -> dict[str, list]:
    """Counts of the pairs' regions by closed forms, as many regions at once as have so many members, and so many wedges
    at most. A region of more wedges is counted alone, and once for all pairs in a row that share it."""
    begin = np.searchsorted(ball, np.arange(n + 1) * n)
    member, size = ball % n, np.diff(begin)
    total = np.r_[0, np.cumsum(np.diff(first)[member] ** 2 // 2)]
    wedges = total[begin[1:]] - total[begin[:-1]]
    both = region == "union"
    wedges = wedges[a] + (wedges[b] if both else 0)
    large = wedges > growth
    counts: dict[str, list] = {s: np.zeros(len(a), np.int64) for s in shapes}
    known: dict[bytes, dict[str, int]] = {}
    for p in np.flatnonzero(large):
        one, two = (member[begin[x] : begin[x + 1]] for x in (a[p], b[p]))
        inside = np.union1d(one, two) if both else np.intersect1d(one, two, assume_unique=True)
        key = inside.tobytes()
        if key not in known:
            if len(known) >= KEPT_REGIONS:
                del known[next(iter(known))]
            known[key] = _large_region(inside, first, ends, shapes, growth)
        for s, c in known[key].items():
            counts[s][p] = c
    rest = np.flatnonzero(~large)
    a, b = a[rest], b[rest]
    work = np.cumsum(size[a] + (size[b] if both else 0) + wedges[rest] // (1 + growth // members))
    cuts = np.unique(np.r_[0, np.searchsorted(work, np.arange(members, work[-1], members)), len(a)]) if len(a) else [0]
    for lo, hi in zip(cuts[:-1], cuts[1:]):
        pa, pb, p = a[lo:hi], b[lo:hi], np.arange(hi - lo)
        inside = np.repeat(p, size[pa]) * n + member[_runs(begin[pa], size[pa])]
        if both:
            inside = _sorted_unique(np.concatenate([inside, np.repeat(p, size[pb]) * n + member[_runs(begin[pb], size[pb])]]))
        else:
            inside = inside[_find(ball, pb[inside // n] * n + inside % n)[1]]
        pair, x = inside // n, inside % n
        degree = first[x + 1] - first[x]
        i = np.repeat(np.arange(len(inside)), degree)
        j, there = _find(inside, pair[i] * n + ends[_runs(first[x], degree)])
        for s, c in _shape_counts(pair, hi - lo, i[there], j[there], shapes).items():
            counts[s][rest[lo:hi]] = c
    return {s: [c] for s, c in counts.items()}


def least_mapping(shape: str) -> list[tuple[int, int]]:
    """(i, j): the i-th member is less than the j-th. Of the mappings that the shape's symmetries make equal, one keeps all."""
    edges = {frozenset(e) for e in CATALOGUE[shape]}
    size = 1 + max(max(e) for e in edges)
    same = [p for p in permutations(range(size)) if {frozenset(p[i] for i in e) for e in edges} == edges]
    out = []
    for v in range(size):
        out += [(v, u) for u in sorted({p[v] for p in same} - {v})]
        same = [p for p in same if p[v] == v]
    return out


def _occurrences(starts, first, ends, n: int, shape: str, growth: int):
    """Occurrences of the shape whose first member is one of the starts, in chunks (rows, members), each once: grown edge
    by edge, and halved where the next edge would make too many rows."""
    edges, less = CATALOGUE[shape], least_mapping(shape)
    key = np.repeat(np.arange(n), np.diff(first)) * n + ends
    size = 1 + max(max(e) for e in edges)
    one = np.full((len(starts), size), -1, np.int64)
    one[:, edges[0][0]] = starts
    todo = [(one, 0)]
    while todo:
        rows, at = todo.pop()
        if not len(rows):
            continue
        if at == len(edges):
            yield rows
            continue
        x, y = edges[at]
        if rows[0, x] >= 0 and rows[0, y] >= 0:
            todo.append((rows[_find(key, rows[:, x] * n + rows[:, y])[1]], at + 1))
            continue
        old, new = (x, y) if rows[0, x] >= 0 else (y, x)
        degree = first[rows[:, old] + 1] - first[rows[:, old]]
        if degree.sum() > growth and len(rows) > 1:
            todo += [(rows[len(rows) // 2 :], at), (rows[: len(rows) // 2], at)]
            continue
        got = ends[_runs(first[rows[:, old]], degree)]
        grown = np.repeat(rows, degree, axis=0)
        fine = (grown != got[:, None]).all(1)
        for i, j in less:
            if i == new and rows[0, j] >= 0:
                fine &= got < grown[:, j]
            elif j == new and rows[0, i] >= 0:
                fine &= grown[:, i] < got
        grown[:, new] = got
        todo.append((grown[fine], at + 1))


def _covers(occ, ball, held, begin, n: int, growth: int):
    """(occurrence's row, vertex), sorted, in chunks of rows: the vertices whose ball holds all members. ``held``: the
    vertices whose ball holds each member, from ``begin`` on."""
    todo = [(0, len(occ))]
    while todo:
        lo, hi = todo.pop()
        m = occ[lo:hi, 0]
        size = begin[m + 1] - begin[m]
        if size.sum() > growth and hi - lo > 1:
            todo += [((lo + hi) // 2, hi), (lo, (lo + hi) // 2)]
            continue
        row, v = np.repeat(np.arange(lo, hi), size), held[_runs(begin[m], size)]
        for i in range(1, occ.shape[1]):
            there = _find(ball, v * n + occ[row, i])[1]
            row, v = row[there], v[there]
        yield row, v


def _by_occurrence(a, b, ball, n: int, first, ends, shapes, growth: int) -> dict[str, list]:
    """Each occurrence adds one to all asked pairs of vertices whose balls hold it."""
    turned = np.sort(ball % n * n + ball // n)
    held, begin = turned % n, np.searchsorted(turned, np.arange(n + 1) * n)
    wanted, own = a * n + b, np.zeros(n, bool)
    own[a] = True
    starts = _sorted_unique(ball[own[ball // n]] % n)
    counts = {}
    for s in shapes:
        total = np.zeros(len(wanted), np.int64)
        for occ in _occurrences(starts, first, ends, n, s, growth):
            for row, v in _covers(occ, ball, held, begin, n, growth):
                later = np.searchsorted(row, row, "right") - np.arange(len(row)) - 1
                later[~own[v]] = 0
                work = np.cumsum(later)
                cuts = np.unique(np.r_[0, np.searchsorted(work, np.arange(growth, work[-1], growth)), len(row)]) if len(row) else [0]
                for lo, hi in zip(cuts[:-1], cuts[1:]):
                    one = np.repeat(v[lo:hi], later[lo:hi])
                    at, there = _find(wanted, one * n + v[_runs(np.arange(lo + 1, hi + 1), later[lo:hi])])
                    total += np.bincount(at[there], minlength=len(wanted))
        counts[s] = [total]
    return counts


def _by_steps(a, b, far, dist, ball, n: int, first, ends, reach: int, shapes, members: int, growth: int) -> dict[str, list]:
    """Counts by steps along edges: count(v2, v3) = count(v1, v2) + gained - lost, with v1 the least neighbour of v3 that
    is one hop nearer to v2. Gained are those that both v2 and v3 cover and that touch the rim, what v3's ball has beside
    v1's; lost are those of the other way round. As many v2 at once as have so many members."""
    turned = np.sort(ball % n * n + ball // n)
    held, begin = turned % n, np.searchsorted(turned, np.arange(n + 1) * n)
    size = np.diff(np.searchsorted(ball, np.arange(n + 1) * n))
    wanted, sources = a * n + b, _sorted_unique(far // n)
    work = np.cumsum(size[sources])
    cuts = np.unique(np.r_[0, np.searchsorted(work, np.arange(members, work[-1], members)), len(sources)]) if len(sources) else [0]
    counts: dict[str, list] = {s: np.zeros(len(wanted), np.int64) for s in shapes}
    for lo, hi in zip(cuts[:-1], cuts[1:]):
        some = slice(np.searchsorted(far, sources[lo] * n), np.searchsorted(far, (sources[hi - 1] + 1) * n))
        pair, d = far[some], dist[some]
        # via: position of (v2, v1) for each (v2, v3)
        v2, v3 = pair // n, pair % n
        degree = first[v3 + 1] - first[v3]
        p = np.repeat(np.arange(len(pair)), degree)
        at, there = _find(pair, v2[p] * n + ends[_runs(first[v3], degree)])
        there &= d[at] == d[p] - 1
        p, at = p[there], at[there]
        start = np.flatnonzero(np.r_[True, p[1:] != p[:-1]]) if len(p) else np.zeros(0, np.int64)
        via = np.full(len(pair), -1)
        via[p[start]] = at[start]
        stepped = np.flatnonzero(via >= 0)
        v1 = v3[via[stepped]]
        edge, to = np.unique(np.r_[v1 * n + v3[stepped], v3[stepped] * n + v1], return_inverse=True)
        gain_of, loss_of = to[: len(stepped)], to[len(stepped) :]
        here = _sorted_unique(v2)
        inside = np.zeros(n, bool)
        inside[v3] = True
        near = np.zeros(n, bool)
        near[here] = True
        starts = _sorted_unique(ball[near[ball // n]] % n)
        for s in shapes:
            step = np.zeros(len(pair), np.int64)
            seed = np.zeros(n, np.int64)
            for occ in _occurrences(starts, first, ends, n, s, growth):
                for row, v in _covers(occ, ball, held, begin, n, growth):
                    row, v = row[inside[v]], v[inside[v]]
                    low = row[0] if len(row) else 0
                    many = row[-1] - low + 1 if len(row) else 1
                    cover = np.sort(v * many + row - low)
                    by = np.searchsorted(cover, np.arange(n + 1) * many)
                    each = np.diff(by)
                    seed[here] += each[here]
                    # occurrences that the head of each edge covers and that touch its rim, so that the tail doesn't cover them
                    head = edge % n
                    e = np.repeat(np.arange(len(edge)), each[head])
                    o = cover[_runs(by[head], each[head])] % many
                    new = ~_find(cover, edge[e] // n * many + o)[1]
                    e, o = e[new], o[new]
                    lead = np.searchsorted(e, np.arange(len(edge) + 1))
                    for which, sign in ((gain_of, 1), (loss_of, -1)):
                        length = np.diff(lead)[which]
                        q = np.repeat(stepped, length)
                        both = _find(cover, v2[q] * many + o[_runs(lead[which], length)])[1]
                        step += sign * np.bincount(q[both], minlength=len(pair))
            known = np.where(d == 0, seed[v2], 0)
            for level in range(1, reach + 1):
                at_level = stepped[d[stepped] == level]
                known[at_level] = known[via[at_level]] + step[at_level]
            at, there = _find(wanted, pair)
            counts[s][at[there]] = known[there]
    return {s: [c] for s, c in counts.items()}


def _counter(k: int, reach: int, shapes, labels, region: str, beyond: int, strategy: str, members: int, growth: int):
    def run(rows):
        heads = np.concatenate([np.zeros(0, np.int64), *(x for x in rows["nbrs"] if x is not None)]).astype(np.int64, copy=False)
        ids = np.unique(np.concatenate([rows["vid"].to_numpy(), pd.unique(heads)]))
        n = len(ids)
        own = np.searchsorted(ids, rows["vid"].to_numpy())
        degree = np.array([0 if x is None else len(x) for x in rows["nbrs"]])
        heads, listed = np.searchsorted(ids, heads), np.zeros(n, bool)
        listed[own] = True
        key = np.repeat(own * n, degree)
        key += heads
        edge = np.flatnonzero(~listed[heads])  # vertices at the edge know only some of their arcs
        del heads
        key = _sorted_unique(np.concatenate([key, key[edge] % n * n + key[edge] // n]) if len(edge) else key)
        first = np.searchsorted(key, np.arange(n + 1) * n)
        ends = key % n
        del key
        label = np.full(n, None, object)
        label[own] = rows["vlabel"].to_numpy()
        sources = np.sort(own[rows["source"].to_numpy()])
        far, dist = _balls(sources, first, ends, n, reach, growth)
        a, b = far // n, far % n
        named = np.array([x is not None and (labels is None or x in labels) for x in label])
        keep = (a < b) & (dist > beyond) & named[a] & named[b]
        if rows["partners"].notna().any():
            asked = rows[rows["source"]]
            lists = [np.asarray(x, np.int64) for x in asked["partners"]]
            at, there = _find(ids, np.concatenate(lists))
            want = np.sort((np.repeat(np.searchsorted(ids, asked["vid"].to_numpy()), [len(x) for x in lists]) * n + at)[there])
            keep &= _find(want, far)[1]
        a, b = a[keep], b[keep]
        if not shapes:
            return pd.DataFrame({"a": ids[a], "b": ids[b], "dist": dist[keep], "label_a": label[a], "label_b": label[b]})
        ball, _ = _balls(_sorted_unique(far % n if strategy == "incremental" else np.concatenate([a, b])), first, ends, n, k, growth)
        if strategy == "occurrence":
            counts = _by_occurrence(a, b, ball, n, first, ends, shapes, growth)
        elif strategy == "incremental":
            counts = _by_steps(a, b, far, dist, ball, n, first, ends, reach, shapes, 16 * members, growth // 4)  # few sources at once would grow the same occurrences again and again
        else:
            counts = _by_region(a, b, ball, n, first, ends, shapes, region, members, growth)
        out = {"a": ids[a], "b": ids[b], "dist": dist[keep], "label_a": label[a], "label_b": label[b]}
        return pd.DataFrame(out | {s: np.concatenate(c) if c else np.zeros(0, np.int64) for s, c in counts.items()})

    return run


def _packed(batches):
    """(vid, degree, near) of (vid, nbrs): the gaps between sorted neighbours, a byte each, and after them those that
    don't fit in one."""
    import pyarrow as pa

    for batch in batches:
        offsets, values = batch["nbrs"].offsets.to_numpy(), batch["nbrs"].values.to_numpy()
        values, offsets = values[offsets[0] : offsets[-1]], offsets - offsets[0]
        gaps = np.diff(values, prepend=0)
        gaps[offsets[:-1]] = values[offsets[:-1]]
        wide = (gaps < 0) | (gaps >= 255)
        small, rest, at = np.where(wide, 255, gaps).astype(np.uint8), gaps[wide].astype("<i8"), np.r_[0, np.cumsum(wide)][offsets]
        near = [small[lo:hi].tobytes() + rest[x:y].tobytes() for lo, hi, x, y in zip(offsets, offsets[1:], at, at[1:])]
        yield pa.RecordBatch.from_arrays([batch["vid"], pa.array(np.diff(offsets).astype(np.int32)), pa.array(near, pa.binary())], ["vid", "degree", "near"])


def _unpacked(degree, near):
    """All neighbours, one vertex's after the other's; each has one at least."""
    gaps = np.concatenate([np.zeros(0, np.uint8), *(np.frombuffer(x, np.uint8, d) for x, d in zip(near, degree))]).astype(np.int64)
    gaps[gaps == 255] = np.concatenate([np.zeros(0, "<i8"), *(np.frombuffer(x, "<i8", offset=d) for x, d in zip(near, degree))])
    begin = np.cumsum(degree) - degree
    start = gaps[begin]
    run = np.cumsum(gaps, out=gaps)
    run -= np.repeat(run[begin] - start, degree)
    return run


def _neighbourhoods(growth: int):
    def run(table):
        import pyarrow as pa

        table = table.sort_by("vid")
        ids, degree = table["vid"].to_numpy(), table["degree"].to_numpy().astype(np.int64)
        at, there = _find(ids, _unpacked(degree, table["near"].to_pylist()))  # sources' neighbours are all there
        ends, first = at[there], np.r_[0, np.cumsum(np.add.reduceat(there, np.cumsum(degree) - degree, dtype=np.int64))]
        del at, there
        own = np.flatnonzero(table["source"].to_numpy(zero_copy_only=False))
        linked, _ = _common(own, first, ends, growth)
        label = np.array(table["vlabel"].to_pylist(), object)
        named, code = np.array([x is not None for x in label], bool), np.full(len(ids), -1)
        names, code[named] = np.unique(label[named], return_inverse=True)
        m, size = max(1, len(names)), np.diff(first)[own]
        codes = code[ends[_runs(first[own], size)]]
        key = np.sort((np.repeat(np.arange(len(own)), size) * m + codes)[codes >= 0])
        start = np.flatnonzero(np.r_[True, key[1:] != key[:-1]]) if len(key) else np.zeros(0, np.int64)
        offsets = pa.array(np.searchsorted(key[start], np.arange(len(own) + 1) * m).astype(np.int32))
        labels = pa.array(names, pa.string()).take(pa.array(key[start] % m))
        return pa.table({
            "vid": ids[own], "degree": size, "nbr_edges": linked // 2,
            "labels": pa.ListArray.from_arrays(offsets, labels), "counts": pa.ListArray.from_arrays(offsets, pa.array(np.diff(np.r_[start, len(key)]).astype(np.int64))),
        })

    return run


def neighbourhoods(g: LabeledGraph) -> DataFrame:
    """(vid, degree, nbr_edges, labels, counts) of each vertex with an arc: its degree, the edges among its neighbours, their
    labels in order and how many have each. A task holds the arcs of a block of vertices and of their neighbours, in
    about a byte or two an arc where near ids are linked; wedges, which outnumber arcs by far, never leave it."""
    arcs = g.links()
    near = g.adjacency().mapInArrow(_packed, "vid long, degree int, near binary")
    near = stored(near.join(g.vertices, "vid", "left"))
    sources, blocks = _blocks(near.select("vid"))
    sources = stored(sources)
    around = sources.join(arcs, sources["vid"] == arcs["a"]).select("block", F.col("b").alias("vid")).union(sources.select("block", "vid")).distinct()
    rows = around.join(near, "vid").join(sources.withColumn("source", F.lit(True)), ["block", "vid"], "left")
    rows = rows.select("block", "vid", "vlabel", "degree", "near", F.coalesce("source", F.lit(False)).alias("source"))
    return rows.repartition(blocks, "block").groupBy("block").applyInArrow(_neighbourhoods(GROWTH), "vid long, degree long, nbr_edges long, labels array<string>, counts array<long>")
