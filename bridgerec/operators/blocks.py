"""Item pairs made in numpy: each task takes whole items with the profiles of their raters, sums a pair's common ratings and returns only what is cut.

The values are those of ``graph.directed_pairs``, ``private.scored_meetings`` and ``paths.with_direct``,
which stay the definition and serve items whose raters have more than ``graph.HEAVY`` blocks.
"""

from __future__ import annotations

import hashlib
import sys
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark import cloudpickle
from pyspark.sql import Column, DataFrame, functions as F

from ..sources.stages import Pick
from . import graph

#: Functions travel whole to the workers, which need not have this package.
cloudpickle.register_pickle_by_value(sys.modules[__name__])
#: Co-ratings that a task takes on average, and the most (but for one item's) that it holds sums of at a time.
TASK, CHUNK = 500_000, 1_000_000
#: Left and right ends of the pairs that are asked: conditions on an entry of ``graph.bundles``.
Ends = tuple[Callable[[Column], Column], Callable[[Column], Column]]


def packed(b: DataFrame, ends: list[Ends], pick: Pick) -> DataFrame:
    """A row for each user and left item (whose raters have at most ``graph.HEAVY`` blocks) with the user's right items as arrays. ``grp``: the place of its ends in the list."""
    both = graph.met_blocks(b)

    def side(i: int, left: Callable[[Column], Column], right: Callable[[Column], Column]) -> Column:
        return F.struct(F.lit(i).alias("grp"), F.filter("xs", lambda x: left(x) & (x["load"] <= graph.HEAVY) & pick(x["item"])).alias("xs"), F.filter("ys", right).alias("ys"))

    sides = F.filter(F.array(*(side(i, *e) for i, e in enumerate(ends))), lambda s: (F.size(s["xs"]) > 0) & (F.size(s["ys"]) > 0))
    s = both.select(F.explode(sides).alias("s")).select("s.grp", "s.xs", *(F.col(f"s.ys.{c}").alias(f"b_{c}") for c in ("item", "z", "norm", "nl")))
    a = s.select("grp", F.explode("xs").alias("a"), "b_item", "b_z", "b_norm", "b_nl")
    return a.select("grp", F.col("a.item").cast("long").alias("item"), "a.z", "a.norm", "a.nl", F.col("b_item").cast("array<long>").alias("b_item"), "b_z", "b_norm", "b_nl")


def far_rows(far: DataFrame, pick: Pick) -> DataFrame:
    """Path similarities in the form of ``packed``, with the group -1."""
    lists = far.where(pick("src_item")).groupBy("src_item").agg(F.collect_list(F.struct("tgt_item", "path_sim")).alias("x"))
    none = F.lit(None)
    return lists.select(F.lit(-1).alias("grp"), F.col("src_item").cast("long").alias("item"), none.cast("double").alias("z"), none.cast("double").alias("norm"), none.cast("long").alias("nl"), F.col("x.tgt_item").cast("array<long>").alias("b_item"), F.col("x.path_sim").alias("b_z"), none.cast("array<double>").alias("b_norm"), none.cast("array<long>").alias("b_nl"))


def rounded(x: np.ndarray, digits: int = 9) -> np.ndarray:
    """Half away from zero at so many digits of the scaled double, without negative zero."""
    y = x * 10.0**digits
    whole = np.trunc(y)
    return (whole + np.sign(y) * (np.abs(y - whole) >= 0.5)) / 10.0**digits + 0.0


def gumbel(seed: str, purpose: str, items: np.ndarray, nbrs: np.ndarray) -> np.ndarray:
    """``rng.gumbel`` of (purpose, item, nbr); items lie together."""
    out, md5, names = np.empty(len(items), "S6"), hashlib.md5, {}
    digests, head, last = [], b"", None
    for a, b in zip(items.tolist(), nbrs.tolist()):
        if a != last:
            last, head = a, f"{seed}|{purpose}|{a}|".encode()
        name = names.get(b)
        if name is None:
            name = names[b] = str(b).encode()
        digests.append(md5(head + name, usedforsecurity=False).digest()[:6])
    out = np.frombuffer(b"".join(digests), np.uint8).reshape(-1, 6).astype(np.float64)
    u = (out @ (256.0 ** np.arange(5, -1, -1)) + 0.5) / float(1 << 48)
    return -np.log(-np.log(u))


def best_first(a: np.ndarray, value: np.ndarray) -> np.ndarray:
    """The order by item, then falling value; equal ones stay as they are. ``a``: rising numbers of items."""
    q = value * 1e9
    if len(a) and np.abs(q).max() < 2**31 - 1 and (np.rint(q) / 1e9 == value).all():
        return np.argsort((a.astype(np.int64) << 32) + (2**31 - np.rint(q).astype(np.int64)), kind="stable")
    return np.lexsort((-value, a))


def ranks(a: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Of rows that lie by item: where each item starts, the item's number for each row, and the row's place there from 0."""
    starts = np.flatnonzero(np.r_[True, a[1:] != a[:-1]]) if len(a) else np.empty(0, np.int64)
    counts = np.diff(np.r_[starts, len(a)])
    nth = np.repeat(np.arange(len(starts)), counts)
    return starts, nth, np.arange(len(a)) - starts[nth]


class Rows:
    """Rows of ``packed`` by item; right ends are flat, with offsets."""

    def __init__(self, table: pa.Table) -> None:
        col = lambda c: table.column(c).combine_chunks()
        flat = lambda c, kind: np.asarray(col(c).flatten(), kind)
        self.item = np.asarray(col("item"))
        self.grp = np.asarray(col("grp"))
        self.z, self.norm = (np.asarray(col(c).fill_null(0.0)) for c in ("z", "norm"))
        self.nl = np.asarray(col("nl").fill_null(0))
        self.sizes = np.asarray(pc.list_value_length(col("b_item"))).astype(np.int64)
        self.at = np.r_[0, np.cumsum(self.sizes)]
        near = np.repeat(self.grp >= 0, self.sizes)
        self.b_item, self.b_z = flat("b_item", np.int64), flat("b_z", np.float64)
        self.b_norm, self.b_nl = np.zeros(len(near)), np.zeros(len(near), np.int64)
        self.b_norm[near], self.b_nl[near] = flat("b_norm", np.float64), flat("b_nl", np.int64)

    def chunks(self) -> Iterator[np.ndarray]:
        """Numbers of rows: whole items, of few enough pairs at a time."""
        order = np.argsort(self.item, kind="stable")
        ends = np.flatnonzero(np.r_[self.item[order][1:] != self.item[order][:-1], True]) + 1
        total, begin, used = np.r_[0, np.cumsum(self.sizes[order])], 0, 0
        for i, e in enumerate(ends):
            nxt = ends[i + 1] if i + 1 < len(ends) else None
            if nxt is None or total[nxt] - used > CHUNK:
                yield order[begin:e]
                begin, used = e, total[e]

    def entries(self, rows: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """For each right end of these rows: its row and its place."""
        row = np.repeat(rows, self.sizes[rows])
        first = np.r_[0, np.cumsum(self.sizes[rows])][:-1]
        return row, np.arange(len(row)) - np.repeat(first - self.at[rows], self.sizes[rows])


def summed(x: Rows, rows: np.ndarray, exact: bool, users: bool = False) -> dict[str, np.ndarray]:
    """A pair's sums: item, nbr, grp, sim, agree, union; with ``exact`` also ss, as ``private.change_of``. Pairs lie by item and neighbour. ``users``: similarities as ``recommend.user_pairs`` has them."""
    row, at = x.entries(rows[x.grp[rows] >= 0])
    differ = x.item[row] != x.b_item[at]
    row, at = row[differ], at[differ]
    items, a = np.unique(x.item[row], return_inverse=True)
    b = x.b_item[at]
    low = b.min() if len(b) else 0
    span = int(b.max() - low) + 1 if len(b) else 1
    if len(items) * span >= 2**62:
        low, (_, code) = 0, np.unique(b, return_inverse=True)
        span = len(b)
    else:
        code = b - low
    key = a.astype(np.int64) * span + code
    order = np.argsort(key)
    key, row, at = key[order], row[order], at[order]
    starts = np.flatnonzero(np.r_[True, key[1:] != key[:-1]]) if len(key) else np.empty(0, np.int64)
    if not len(starts):
        none = np.empty(0)
        return {c: none.astype(np.int64) for c in ("item", "nbr", "grp", "agree", "union")} | {"sim": none, "ss": none}
    common = np.diff(np.r_[starts, len(key)])
    za, zb = x.z[row], x.b_z[at]
    dot = np.add.reduceat(za * zb, starts)
    agree = np.add.reduceat(((x.nl[row] ^ x.b_nl[at]) & 1) == 0, starts, dtype=np.int64)
    r, t = row[starts], at[starts]
    norm = x.norm[r] * x.b_norm[t]
    norm = rounded(norm, 12) if users else norm
    sim = np.where(norm == 0, 0.0, rounded(dot / np.where(norm == 0, 1.0, norm)))
    out = {"item": x.item[r], "nbr": x.b_item[t], "grp": x.grp[r], "sim": sim, "agree": agree, "union": (x.nl[r] >> 1) + (x.b_nl[t] >> 1) - common}
    if exact:
        rest = [np.sqrt(np.maximum(0.0, rounded(n**2 - z**2))) for n, z in ((x.norm[row], za), (x.b_norm[at], zb))]
        left = rounded(rest[0] * rest[1])
        gone, of = left == 0, np.repeat(np.arange(len(starts)), common)
        change = np.where(gone, np.abs(sim[of]), np.abs((dot[of] - za * zb) / np.where(gone, 1.0, left) - sim[of]))
        out["ss"] = rounded(np.maximum.reduceat(change, starts))
    return out


def taken(p: dict[str, np.ndarray], keep: np.ndarray) -> dict[str, np.ndarray]:
    return {c: v[keep] for c, v in p.items()}


def run(rows: DataFrame, parts: int, schema: str, each: Callable[[Rows, np.ndarray], dict[str, np.ndarray]]) -> DataFrame:
    """``each`` of every chunk of items; an item's rows are dealt to one task."""

    def tasks(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        got = [b for b in batches if b.num_rows]
        if not got:
            return
        x = Rows(pa.Table.from_batches(got))
        del got
        for some in x.chunks():
            out = each(x, some)
            if len(next(iter(out.values()))):
                yield pa.RecordBatch.from_arrays([pa.array(v) for v in out.values()], list(out))

    spark = rows.sparkSession
    name = "spark.sql.execution.arrow.maxBytesPerBatch"
    if spark.conf.get(name, None) in (None, "-1") or int(spark.conf.get(name)) > 4 << 20:
        spark.conf.set(name, str(4 << 20))
    return rows.repartition(parts, "item").mapInArrow(tasks, schema)


def nearest(rows: DataFrame, parts: int, k: int | None, agreeing: bool = False, users: bool = False) -> DataFrame:
    """(grp, item, nbr, sim, agree, agree_norm, rank): each item's k most similar neighbours, ties to the smaller id; ``agreeing``: among those with an agreement."""

    def each(x: Rows, some: np.ndarray) -> dict[str, np.ndarray]:
        p = summed(x, some, False, users)
        if agreeing:
            p = taken(p, p["agree"] > 0)
        _, nth, _ = ranks(p["item"])
        p = taken(p, best_first(nth, p["sim"]))
        rank = ranks(p["item"])[2] + 1
        if k is not None:
            p, rank = taken(p, rank <= k), rank[rank <= k]
        return {"grp": p["grp"].astype(np.int32), "item": p["item"], "nbr": p["nbr"], "sim": p["sim"], "agree": p["agree"], "agree_norm": rounded(p["agree"] / np.maximum(p["union"], 1)), "rank": rank.astype(np.int32)}

    return run(rows, parts, "grp int, item long, nbr long, sim double, agree long, agree_norm double, rank int", each)


def standins(rows: DataFrame, parts: int, span: float, eps: list[float | None], seed: str) -> DataFrame:
    """(eps, src_item, tgt_item, path_sim): for each eps the exponential mechanism's draw, and the best where it is null, among an item's pairs and the path similarities of ``far_rows`` that no pair replaces."""

    def each(x: Rows, some: np.ndarray) -> dict[str, np.ndarray]:
        p = summed(x, some, False)
        row, at = x.entries(some[x.grp[some] < 0])
        item, nbr, sim = (np.r_[p[c], more] for c, more in (("item", x.item[row]), ("nbr", x.b_item[at]), ("sim", x.b_z[at])))
        order = np.lexsort((np.arange(len(item)) >= len(p["item"]), nbr, item))
        item, nbr, sim = item[order], nbr[order], sim[order]
        first = np.r_[True, (item[1:] != item[:-1]) | (nbr[1:] != nbr[:-1])] if len(item) else np.empty(0, bool)
        item, nbr, sim = item[first], nbr[first], sim[first]  # a pair's own similarity lies before that of its paths
        starts, nth, _ = ranks(item)
        noise = gumbel(seed, "standin", item, nbr) if any(e is not None for e in eps) else None
        hits = []
        for e in eps:
            if e is None:
                hits.append(best_first(nth, sim)[starts] if len(starts) else starts)
            else:
                last = np.lexsort((nbr, rounded(e * sim / (2 * span) + noise, 12), nth))
                hits.append(last[np.r_[starts[1:], len(item)] - 1] if len(starts) else starts)
        hit = np.concatenate(hits)
        label = pa.array([e for e in eps for _ in range(len(starts))], pa.float64())
        return {"eps": label, "src_item": item[hit], "tgt_item": nbr[hit], "path_sim": sim[hit]}

    return run(rows, parts, "eps double, src_item long, tgt_item long, path_sim double", each)


def drawn(rows: DataFrame, parts: int, settings: list[tuple[float, int]], rho: float, floor: float, seed: str, purpose: str = "nbr", users: bool = False) -> DataFrame:
    """(item, nbr, sim, ss, eps2, k, rank): ``private.neighbours`` of ``private.scored_meetings`` for each (eps2, k)."""

    def each(x: Rows, some: np.ndarray) -> dict[str, np.ndarray]:
        p = summed(x, some, True, users)
        starts, nth, _ = ranks(p["item"])
        out = {c: [] for c in ("item", "nbr", "sim", "ss", "eps2", "k", "rank")}
        if not len(starts):
            return {c: np.empty(0) for c in out}
        counts = np.diff(np.r_[starts, len(nth)])
        fall = p["sim"][best_first(nth, p["sim"])]
        ss_max, v = np.maximum.reduceat(p["ss"], starts), np.maximum.reduceat(p["union"], starts)
        noise = gumbel(seed, purpose, p["item"], p["nbr"])
        for eps2, k in settings:
            kth = fall[starts + np.minimum(k, counts) - 1]
            width = 4.0 * k * ss_max / eps2 * np.maximum(0.0, np.log(k * np.maximum(1, v - k) / rho))
            low = rounded(kth - rounded(np.minimum(kth, width)))
            noisy = rounded(eps2 * np.maximum(p["sim"], low[nth]) / (4.0 * k * np.maximum(p["ss"], floor)) + noise)
            order = np.lexsort((-noisy, nth))
            rank = ranks(nth[order])[2] + 1
            order, rank = order[rank <= k], rank[rank <= k]
            for c in ("item", "nbr", "sim", "ss"):
                out[c].append(p[c][order])
            for c, value in (("eps2", np.full(len(order), float(eps2))), ("k", np.full(len(order), k, np.int32)), ("rank", rank.astype(np.int32))):
                out[c].append(value)
        return {c: np.concatenate(v) for c, v in out.items()}

    return run(rows, parts, "item long, nbr long, sim double, ss double, eps2 double, k int, rank int", each)
