"""Near-duplicate vectors by NN-descent.

0. Equal vectors of one label fold into one class, which stands for them.
1. Classes of one label and length are dealt several times by signs of random
   projections; the deals are as many as a pair at the threshold needs to meet
   in one of them. Within a block each vector finds its first neighbours.
2. Each round, a vector introduces those on its list, and itself, to each other
   if one of the two is new on it (the join of neighbours of neighbours). Who is
   nearer than the last on a member's list goes onto it.
3. Whatever two vectors at or over the threshold meet, in a block or at a host,
   become an edge if they are not connected yet, whether or not a list has room
   for it. Edges give components. A list that its own component's vectors fill
   is saturated; it is enlarged: members of the component take no places from
   others, who have as many of their own. So a saturated vector still learns of
   vectors outside its component. Rounds go on while components grow by more than
   ``STILL``, as is usual for the descent, and until the audit passes.
4. At the end the lists of a component are enlarged to the whole of it, block
   against block, in double precision; only counts leave a task. So links inside
   a component are complete, however large it is.
5. An audit compares query vectors with all rows, in blocks. They are drawn from
   every size of component, more of them from larger tables. A query counts if
   all its links are found. If the share of those is below ``RECALL``, another round follows; after
   ``ROUNDS`` all vectors of a label are compared, block against block. Where no
   query has a link, more are asked. What was measured is logged.

Blocks, hosts and pairs of blocks are rows that hold their vectors, so a task
works through many of them at once. A block has at most about MOST vectors: a
crowded one is dealt by more signs, and what these leave together by chance.

Defined results: a vector that is null, zero, or holds null or non-finite
components, and one without label, has no links and is its own component; a
null vec_id has a row with a null component; rows that repeat a vec_id are one
vector (the smallest of theirs), and each has a row.
"""

from __future__ import annotations

import logging
import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window, functions as F

from .common import attached, binary_array, bounded_batches, connected_components, materialise, release, table

log = logging.getLogger(__name__)

THRESHOLD = 0.98
#: Neighbours on a list (of a vector's component, and of others), vectors a block should have and may have.
NEIGHBOURS, BLOCK, MOST = 10, 32, 256
#: Signs of a deal, share of pairs at the threshold that should meet in a block, and the most deals.
SIGNS, MEET, MOST_DEALS = 40, 0.995, 40
#: Most rounds, edges that a round may still add for each linked vector, share of queries with all their links, queries.
ROUNDS, STILL, RECALL, QUERIES = 6, 0.001, 0.98, 1024
#: Vectors of a block when a component is searched in whole.
WHOLE = 512
ENTRY = "vec_id long, near long, sim float, kind byte"
#: Kinds of entries: for a list, an edge to compare in double precision, an edge.
LISTED, OPEN, EDGE = 0, 1, 2


def vectors(df: DataFrame, key: str = "vec_id", embedding: str = "embedding", label: str = "label") -> DataFrame:
    """(vec_id, space, v): usable vectors, as bytes of doubles; space is length and label."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            lists = b.column(2)
            off = lists.offsets.to_numpy().astype(np.int64)
            x = lists.values.to_numpy(zero_copy_only=False).astype(np.float64)[off[0] : off[-1]]
            off = off - off[0]
            bad, some = (np.append(0, np.cumsum(~np.isfinite(x))), np.append(0, np.cumsum(x != 0)))
            ok = lists.is_valid().to_numpy(zero_copy_only=False) & (np.diff(bad[off]) == 0) & (np.diff(some[off]) > 0)
            v = binary_array(x.view(np.uint8), off * 8).cast(pa.binary())
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), v], ["vec_id", "label", "v"]).filter(pa.array(ok))

    rows = df.where(F.col(key).isNotNull() & F.col(label).isNotNull()).select(F.col(key).cast("long").alias("vec_id"), F.col(label).cast("string").alias("label"), F.col(embedding).cast("array<double>").alias("v"))
    good = rows.mapInArrow(run, "vec_id long, label string, v binary")
    good = good.withColumn("space", F.concat_ws("/", F.octet_length("v").cast("string"), "label"))
    # A group per vec_id: equal rows fold into one before they are shuffled.
    return good.groupBy("vec_id").agg(F.min(F.struct("v", "space")).alias("x")).select("vec_id", "x.space", "x.v")


def classes(vecs: DataFrame) -> DataFrame:
    """(vec_id, space, v, n): equal vectors as one, by the smallest id; n of them."""
    return vecs.groupBy("space", "v").agg(F.min("vec_id").alias("vec_id"), F.count("*").alias("n")).select("vec_id", "space", "v", "n")


def unit_rows(x: np.ndarray) -> np.ndarray:
    x = x / np.abs(x).max(axis=1, keepdims=True)
    return x / np.sqrt((x * x).sum(axis=1, keepdims=True))


def offsets_of(raw: pa.Array) -> np.ndarray:
    kind = np.int64 if pa.types.is_large_binary(raw.type) else np.int32
    return np.frombuffer(raw.buffers()[1], kind)[raw.offset : raw.offset + len(raw) + 1].astype(np.int64) if len(raw) else np.zeros(1, np.int64)


def matrix(raw: pa.Array, kind: type = np.float64) -> np.ndarray:
    """The vectors of a binary array, which are of one length, as rows."""
    off = offsets_of(raw)
    return np.frombuffer(raw.buffers()[2].slice(off[0], off[-1] - off[0]).to_pybytes(), kind).reshape(len(raw), -1)


def by_length(raw: pa.Array) -> Iterator[np.ndarray]:
    """Places of the vectors of each length."""
    size = np.diff(offsets_of(raw))
    for n in np.unique(size):
        yield np.flatnonzero(size == n)


def coded(vecs: DataFrame) -> DataFrame:
    """``vecs`` plus u, the unit vector in single precision, and codes: signs of random projections for each deal.

    The planes depend on the length only.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            unit, codes = [b""] * len(b), np.zeros((len(b), MOST_DEALS), np.int64)
            for at in by_length(b.column(2)):
                x = unit_rows(matrix(b.column(2).take(pa.array(at)))).astype(np.float32)
                for i, u in zip(at.tolist(), x, strict=True):
                    unit[i] = u.tobytes()
                planes = np.random.RandomState(x.shape[1]).standard_normal((x.shape[1], MOST_DEALS * SIGNS)).astype(np.float32)
                signs = (x @ planes > 0).reshape(len(x), MOST_DEALS, SIGNS)
                codes[at] = signs @ (1 << np.arange(SIGNS, dtype=np.int64))
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array(unit, pa.binary()), pa.array(list(codes), pa.list_(pa.int64()))], [*b.schema.names, "u", "codes"])

    return vecs.mapInArrow(run, "vec_id long, space string, v binary, n long, u binary, codes array<long>")


def together(by: list[str], rows: DataFrame, *cols: str) -> DataFrame:
    """A row for each group, with its members' columns as lists."""
    return bounded_batches(rows.groupBy(*by).agg(F.collect_list(F.struct(*cols)).alias("m")))


def members(b: pa.RecordBatch, column: int) -> tuple[np.ndarray, pa.StructArray]:
    """Bounds of each row's members, and all of them."""
    lists = b.column(column)
    off = lists.offsets.to_numpy().astype(np.int64)
    return off - off[0], lists.values.slice(off[0], off[-1] - off[0])


def margin(size: int) -> float:
    """What single precision may be wrong by in a product of unit vectors."""
    return size * 2.0**-23


class Found:
    """Entries for lists, and edges, of one batch."""

    def __init__(self) -> None:
        self.parts: list[tuple[np.ndarray, np.ndarray, np.ndarray, int]] = []

    def add(self, a: np.ndarray, b: np.ndarray, sim: np.ndarray, kind: int) -> None:
        if len(a):
            self.parts.append((a, b, sim, kind))

    def batch(self) -> pa.RecordBatch:
        none = np.zeros(0, np.int64)
        a, b, s = (np.concatenate([p[k] for p in self.parts] or [none]) for k in range(3))
        kind = np.concatenate([np.full(len(p[0]), p[3], np.int8) for p in self.parts] or [none.astype(np.int8)])
        return pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(b, pa.int64()), pa.array(s.astype(np.float32)), pa.array(kind)], ["vec_id", "near", "sim", "kind"])


def forest(ids: np.ndarray, s: np.ndarray, threshold: float, slack: float, comp: np.ndarray, out: Found) -> np.ndarray:
    """Adds edges that connect what ``s`` links and ``comp`` does not yet; returns the groups after that.

    A pair within the slack of the threshold is to be verified, and connects nothing here.
    """
    sure, same = s >= threshold + slack, comp[:, None] == comp[None, :]
    group = np.full(len(ids), -1)
    for x in np.flatnonzero((sure & ~same).any(1)).tolist():
        if group[x] >= 0:
            continue
        front, group[x] = np.array([x]), x
        while len(front):
            hit = (sure[front] | same[front]) & (group < 0)
            new = np.flatnonzero(hit.any(0))
            if len(new):
                by = front[hit[:, new].argmax(0)]
                link = ~same[by, new]
                out.add(ids[by[link]], ids[new[link]], s[by[link], new[link]], EDGE)
            group[new], front = x, new
    group = np.where(group < 0, same.argmax(1), group)
    if slack:
        i, j = np.nonzero(np.triu((s >= threshold - slack) & ~sure, 1) & (group[:, None] != group[None, :]))
        out.add(ids[i], ids[j], s[i, j], OPEN)
    return group


def nearest(ids: np.ndarray, s: np.ndarray, allowed: np.ndarray, most: int, out: Found) -> None:
    """Adds each vector's ``most`` nearest among the allowed."""
    s = np.where(allowed, s, np.float32(-2))
    k = min(most, len(ids) - 1)
    near = np.argpartition(-s, k - 1, axis=1)[:, :k]
    sims = np.take_along_axis(s, near, 1)
    ok = sims > -2
    out.add(np.repeat(ids, ok.sum(1)), ids[near[ok]], sims[ok], LISTED)


def deals_for(bits: int, threshold: float) -> int:
    """Deals until a pair at the threshold has met with a chance of MEET; a plane keeps its sides with 1 - angle / pi."""
    meets = (1 - math.acos(min(1.0, max(-1.0, threshold))) / math.pi) ** bits
    return MOST_DEALS if meets <= 0 else max(2, min(MOST_DEALS, math.ceil(math.log(1 - MEET) / math.log(1 - meets + 1e-12))))


def first_entries(vecs: DataFrame, threshold: float, most: int) -> DataFrame:
    """Entries and edges of all blocks of all deals."""

    def cell(bits: Column) -> Column:
        return F.pmod(F.col("code"), F.pow(F.lit(2.0), bits).cast("long"))

    spaces = vecs.groupBy("space").agg(F.greatest(F.lit(0), F.least(F.lit(SIGNS // 2), F.floor(F.log2(F.count("*") / F.lit(BLOCK))))).cast("int").alias("bits"))
    spaces = materialise(spaces, "spaces")
    deals = deals_for(spaces.agg(F.coalesce(F.max("bits"), F.lit(0)).alias("b")).first()["b"], threshold)
    each = vecs.select("vec_id", "space", F.posexplode(F.slice("codes", 1, deals)).alias("deal", "code")).join(spaces, "space")
    each, total = each.withColumn("cell", cell(F.col("bits"))), deals * vecs.count()
    # A crowded cell is dealt by more signs; vectors that these leave together are dealt at random, anew in each deal.
    crowd = each.groupBy("space", "deal", "cell").agg(F.ceil(F.log2(F.count("*") / F.lit(MOST / 2))).alias("more"), F.count("*").alias("n")).where("more > 0")
    each = attached(each, crowd, ["space", "deal", "cell"], total).withColumn("bits", F.least(F.lit(SIGNS), F.col("bits") + F.coalesce("more", F.lit(0))).cast("int")).withColumn("cell", cell(F.col("bits")))
    each = materialise(each.select("vec_id", "space", "deal", "bits", "cell"), "dealt")
    size = each.groupBy("space", "deal", "bits", "cell").agg(F.ceil(F.count("*") / F.lit(MOST)).alias("parts"), F.count("*").alias("n")).where("parts > 1")
    each = attached(each, size, ["space", "deal", "bits", "cell"], total).withColumn("part", F.pmod(F.xxhash64("vec_id", "deal"), F.coalesce("parts", F.lit(1))))
    blocks = together(["space", "deal", "bits", "cell", "part"], each.join(vecs.select("vec_id", "u"), "vec_id"), "vec_id", "u").select("m").where(F.size("m") > 1)

    def search(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            out, (off, m) = Found(), members(b, 0)
            every, raw = m.field(0).to_numpy(), m.field(1)
            for lo, hi in zip(off[:-1].tolist(), off[1:].tolist(), strict=True):
                ids, x = every[lo:hi], matrix(raw.slice(lo, hi - lo), np.float32)
                s = x @ x.T
                group = forest(ids, s, threshold, margin(x.shape[1]), np.arange(len(ids)), out)
                other = group[:, None] != group[None, :]
                nearest(ids, s, other, most, out)
                np.fill_diagonal(other, True)
                nearest(ids, s, ~other, most, out)
            yield out.batch()

    return blocks.mapInArrow(search, ENTRY)


def ranked(entries: DataFrame, comps: DataFrame, most: int) -> DataFrame:
    """(vec_id, near, sim, own, old): each vector's ``most`` nearest of its component (own) and of others."""
    best = entries.groupBy("vec_id", "near").agg(F.max("sim").alias("sim"), F.max("old").alias("old"))
    mine = comps.select(F.col("id").alias("vec_id"), F.col("component_id").alias("c"))
    theirs = comps.select(F.col("id").alias("near"), F.col("component_id").alias("d"))
    best = best.join(mine, "vec_id", "left").join(theirs, "near", "left").withColumn("own", F.coalesce(F.col("c") == F.col("d"), F.lit(False)))
    nth = F.row_number().over(Window.partitionBy("vec_id", "own").orderBy(F.desc("sim"), "near"))
    return best.withColumn("nth", nth).where(F.col("nth") <= most).select("vec_id", "near", "sim", "own", "old")


def descend(lists: DataFrame, vecs: DataFrame, comps: DataFrame, threshold: float, most: int) -> DataFrame:
    """Entries and edges of one round: every vector introduces those on its list, and itself, if one of the two is new on it.

    A member brings the similarity that an entry must pass to get onto its list.
    """
    def last(own: bool) -> Column:
        mine = F.when(F.col("own") == own, F.col("sim"))
        return F.when(F.count(mine) >= most, F.min(mine)).otherwise(F.lit(-2.0)).cast("float")

    full = lists.groupBy("vec_id").agg(last(False).alias("last_other"), last(True).alias("last_own"))
    state = vecs.select("vec_id", "u").join(full, "vec_id").join(comps.select(F.col("id").alias("vec_id"), "component_id"), "vec_id", "left")
    state = state.select("vec_id", "u", "last_other", "last_own", F.coalesce("component_id", "vec_id").alias("comp"))
    hosts = lists.groupBy("vec_id").agg(F.min("old").alias("old")).where("not old").select("vec_id")
    on_list = lists.join(hosts, "vec_id", "left_semi").select(F.col("vec_id").alias("host"), F.col("near").alias("vec_id"), "old")
    # The host itself is as new as anyone on its list: it met them when they got there.
    member = on_list.unionByName(hosts.select(F.col("vec_id").alias("host"), "vec_id", F.lit(True).alias("old")))
    groups = together(["host"], member.join(state, "vec_id"), "vec_id", "u", "last_other", "last_own", "comp", "old").select("m").where(F.size("m") > 1)

    def meet(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            out, (off, m) = Found(), members(b, 0)
            ids, raw, comp, old = m.field(0).to_numpy(), m.field(1), m.field(4).to_numpy(), m.field(5).to_numpy(zero_copy_only=False)
            last = np.stack([m.field(2).to_numpy(), m.field(3).to_numpy()])
            for at in by_length(raw):  # hosts of one length and of as many members go at once
                x = matrix(raw.take(pa.array(at)), np.float32)
                place = np.full(len(ids), -1)
                place[at] = np.arange(len(at))
                rows = np.flatnonzero((np.diff(off) > 0) & (place[np.minimum(off[:-1], len(ids) - 1)] >= 0))
                size = np.diff(off)[rows]
                for n in np.unique(size):
                    for few in np.array_split(rows[size == n], max(1, int((size == n).sum()) // 256)):
                        w = off[few][:, None] + np.arange(n)
                        y = x[place[w]]
                        s = y @ y.transpose(0, 2, 1)
                        same = comp[w][:, :, None] == comp[w][:, None, :]
                        bound = np.where(same, last[1][w][:, :, None], last[0][w][:, :, None])
                        fresh = ~(old[w][:, :, None] & old[w][:, None, :])
                        h, i, j = np.nonzero((s > bound) & fresh & ~np.eye(n, dtype=bool))
                        out.add(ids[w[h, i]], ids[w[h, j]], s[h, i, j], LISTED)
                        near = (s >= threshold - margin(x.shape[1])) & ~same
                        for k in np.flatnonzero(near.any((1, 2))):
                            forest(ids[w[k]], s[k], threshold, margin(x.shape[1]), comp[w[k]], out)
            yield out.batch()

    return groups.mapInArrow(meet, ENTRY).where("vec_id <> near")


def verified(found: DataFrame, vecs: DataFrame, threshold: float) -> DataFrame:
    """(a, b): edges; open ones are compared in double precision."""
    a, b = F.least("vec_id", "near").alias("a"), F.greatest("vec_id", "near").alias("b")
    v = vecs.select("vec_id", "v")
    open_ = found.where(F.col("kind") == OPEN).select(a, b).distinct()
    both = open_.join(v.select(F.col("vec_id").alias("a"), F.col("v").alias("va")), "a").join(v.select(F.col("vec_id").alias("b"), F.col("v").alias("vb")), "b")

    def exact(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            keep = np.zeros(len(b), bool)
            for at in by_length(b.column(2)):
                x, y = (unit_rows(matrix(b.column(k).take(pa.array(at)))) for k in (2, 3))
                keep[at] = (x * y).sum(1) >= threshold
            yield b.filter(pa.array(keep)).select([0, 1])

    sure = found.where(F.col("kind") == EDGE).select(a, b).distinct()
    return sure.unionByName(both.select("a", "b", "va", "vb").mapInArrow(exact, "a long, b long"))


def joined(comps: DataFrame, links: DataFrame) -> DataFrame:
    """Components (id, component_id) after more links (a, b): components are joined as wholes."""
    named = comps.select(F.col("id").alias("a"), F.col("component_id").alias("ca"))
    x = links.join(named, "a", "left").join(named.select(F.col("a").alias("b"), F.col("ca").alias("cb")), "b", "left")
    top = materialise(connected_components(x.select(F.coalesce("ca", "a").alias("a"), F.coalesce("cb", "b").alias("b"))), "tops")
    moved = comps.join(top.select(F.col("id").alias("component_id"), F.col("component_id").alias("top")), "component_id", "left").select("id", F.coalesce("top", "component_id").alias("component_id"))
    # Ends of links that were in no component yet; a component is named by one of its members.
    fresh = top.join(comps, "id", "left_anti")
    return moved.unionByName(fresh)


def block_pairs(rows: DataFrame, by: str) -> DataFrame:
    """(by, i, j, second, vec_id): members (vec_id, by) in blocks, each with every block of its group."""
    size = rows.groupBy(by).agg(F.ceil(F.count("*") / F.lit(WHOLE)).cast("int").alias("blocks"))
    dealt = rows.join(size, by).withColumn("own", F.pmod(F.xxhash64("vec_id"), F.col("blocks")).cast("int"))
    units = dealt.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))
    return units.select(by, F.least("own", "other").alias("i"), F.greatest("own", "other").alias("j"), (F.col("own") > F.col("other")).alias("second"), "vec_id")


def whole_components(comps: DataFrame, vecs: DataFrame, threshold: float) -> DataFrame:
    """(vec_id, n_links): exact counts within each component, by units of two blocks; a class counts as its n vectors."""
    units = block_pairs(comps.withColumnRenamed("id", "vec_id"), "component_id").join(vecs.select("vec_id", "v", "n"), "vec_id")
    rows = together(["component_id", "i", "j"], units, "vec_id", "v", "n", "second").select("m", (F.col("i") == F.col("j")).alias("alone"))

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            off, m = members(b, 0)
            ids, raw, w, second = m.field(0).to_numpy(), m.field(1), m.field(2).to_numpy().astype(np.float64), m.field(3).to_numpy(zero_copy_only=False)
            n = np.zeros(len(ids))
            for lo, hi, alone in zip(off[:-1].tolist(), off[1:].tolist(), b.column(1).to_pylist(), strict=True):
                x = unit_rows(matrix(raw.slice(lo, hi - lo)))
                if alone:
                    hit = x @ x.T >= threshold
                    n[lo:hi] = hit @ w[lo:hi] - hit.diagonal()
                else:
                    q = second[lo:hi]
                    hit = x[~q] @ x[q].T >= threshold
                    n[lo:hi][~q], n[lo:hi][q] = hit @ w[lo:hi][q], w[lo:hi][~q] @ hit
            yield pa.RecordBatch.from_arrays([pa.array(ids), pa.array(n.astype(np.int64))], ["vec_id", "n"])

    return rows.mapInArrow(count, "vec_id long, n long").groupBy("vec_id").agg(F.sum("n").alias("n_links"))


def audit(comps: DataFrame, vecs: DataFrame, threshold: float, recall: float, queries: int = QUERIES) -> bool | None:
    """Whether enough vectors have all their links inside their component; None if too few links were seen to say.

    All rows are compared, in Arrow batches, with max(queries, 2 * sqrt(rows)) vectors, which are broadcast.
    """
    total = vecs.count()
    queries = max(queries, math.ceil(2 * math.sqrt(total)))
    sizes = comps.groupBy("component_id").agg(F.count("*").alias("size"))
    placed = vecs.join(comps.join(sizes, "component_id").withColumnRenamed("id", "vec_id"), "vec_id", "left")
    placed = placed.select("vec_id", "space", "v", F.coalesce("component_id", "vec_id").alias("own"), F.coalesce(F.floor(F.log2("size")), F.lit(0)).cast("int").alias("stratum"))
    placed = materialise(placed, "placed")
    many = {r["stratum"]: r["count"] for r in placed.groupBy("stratum").count().collect()}
    # Vectors without a found link are the most; they get as many queries as all others together. Hashes choose: no sort, no exchange.
    each = queries if total <= queries else math.ceil(queries / max(1, len(many) - 1))
    share = F.lit(0.0)
    for s, n in many.items():
        share = F.when(F.col("stratum") == s, F.lit((each if s else queries) / n)).otherwise(share)
    asked = placed.where(F.pmod(F.xxhash64("vec_id"), F.lit(1 << 30)) < share * (1 << 30)).collect()
    by: dict[str, tuple[np.ndarray, np.ndarray, np.ndarray]] = {}
    for space in {r["space"] for r in asked}:
        mine = [r for r in asked if r["space"] == space]
        by[space] = (np.array([r["vec_id"] for r in mine]), np.array([r["own"] for r in mine]), unit_rows(np.stack([np.frombuffer(r["v"], np.float64) for r in mine])))
    shared = vecs.sparkSession.sparkContext.broadcast(by)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            ids, own = b.column(0).to_numpy(), b.column(3).to_numpy()
            spaces = b.column(1).dictionary_encode()
            for k, space in enumerate(spaces.dictionary.to_pylist()):
                if space in shared.value:
                    q, comp, x = shared.value[space]
                    at = np.flatnonzero(spaces.indices.to_numpy() == k)
                    hit = (x @ unit_rows(matrix(b.column(2).take(pa.array(at)))).T >= threshold) & (q[:, None] != ids[at])
                    lost = (hit & (comp[:, None] != own[at])).sum(1)
                    some = np.flatnonzero(hit.any(1))
                    yield pa.RecordBatch.from_arrays([pa.array(q[some]), pa.array(lost[some])], ["vec_id", "lost"])

    seen = placed.select("vec_id", "space", "v", "own").mapInArrow(run, "vec_id long, lost long").groupBy("vec_id").agg(F.sum("lost").alias("lost"))
    lost = {r["vec_id"]: r["lost"] for r in seen.collect()}
    release(placed)
    log.info("audit: %d queries, %d with links, %d of them with all links", len(asked), len(lost), sum(not x for x in lost.values()))
    strata = {s: (n, sum(r["stratum"] == s for r in asked), [lost[r["vec_id"]] for r in asked if r["stratum"] == s and r["vec_id"] in lost]) for s, n in many.items()}
    return None if not lost and len(asked) < total else enough(strata, recall)


def passes(comps: DataFrame, vecs: DataFrame, threshold: float, recall: float) -> bool:
    """The audit; where no query has a link, one with eight times the queries. If these see none either, links are rarer than one in a thousand."""
    found = audit(comps, vecs, threshold, recall)
    return (audit(comps, vecs, threshold, recall, 8 * QUERIES) is not False) if found is None else found


def enough(strata: dict[int, tuple[int, int, list[int]]], recall: float) -> bool:
    """By stratum: vectors, queries, and lost links of each query that has links.

    Every size of component must reach the recall. Vectors without a found link have none to
    show, so those of them with lost links are held against the vectors in components of under 8.
    """
    if not any(lost for _, _, lost in strata.values()):
        return all(n == asked for n, asked, _ in strata.values())  # no link seen is no evidence, unless all are asked
    linked = found = 0.0
    for s, (n, asked, lost) in strata.items():
        good = sum(x == 0 for x in lost)
        if s and good < recall * len(lost):
            return False
        if s < 3:
            linked, found = linked + n * len(lost) / asked, found + n * good / asked
    return found >= recall * linked


def all_components(vecs: DataFrame, threshold: float) -> DataFrame:
    """Components by comparing all vectors of a space, by units of two blocks; a unit gives edges that connect what it sees."""
    units = block_pairs(vecs.select("vec_id", "space"), "space").join(vecs.select("vec_id", "v"), "vec_id")

    def edges(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            out, (off, m) = Found(), members(b, 0)
            every, raw = m.field(0).to_numpy(), m.field(1)
            for lo, hi in zip(off[:-1].tolist(), off[1:].tolist(), strict=True):
                x = unit_rows(matrix(raw.slice(lo, hi - lo)))
                forest(every[lo:hi], x @ x.T, threshold, 0.0, np.arange(hi - lo), out)
            yield out.batch()

    found = together(["space", "i", "j"], units, "vec_id", "v").select("m").mapInArrow(edges, ENTRY)
    return connected_components(found.select(F.col("vec_id").alias("a"), F.col("near").alias("b")))


def near_duplicates(df: DataFrame, key: str = "vec_id", embedding: str = "embedding", label: str = "label", threshold: float = THRESHOLD, rounds: int = ROUNDS, recall: float = RECALL) -> DataFrame:
    """(vec_id, n_links, component_id, kept): a row for each row of ``df``."""
    every = materialise(vectors(bounded_batches(df), key, embedding, label), "every")
    vecs = materialise(coded(classes(every)), "vectors")
    entries = materialise(first_entries(vecs, threshold, NEIGHBOURS // 2), "entries")
    comps = materialise(connected_components(verified(entries, vecs, threshold)), "components")
    lists = materialise(ranked(entries.where(F.col("kind") == LISTED).withColumn("old", F.lit(False)), comps, NEIGHBOURS), "lists")
    release(entries)
    for _ in range(rounds):
        found = materialise(descend(lists, vecs, comps, threshold, NEIGHBOURS), "entries")
        grown = materialise(verified(found, vecs, threshold), "edges")
        more = grown.count()
        if more:
            wider = materialise(joined(comps, grown), "components")
            release(comps)
            comps = wider
        log.info("%d edges more between components", more)
        if more <= STILL * comps.count() and passes(comps, vecs, threshold, recall):
            break
        both = lists.select("vec_id", "near", "sim", F.lit(True).alias("old")).unionByName(found.where(F.col("kind") == LISTED).select("vec_id", "near", "sim", F.lit(False).alias("old")))
        fresh = materialise(ranked(both, comps, NEIGHBOURS), "lists")
        release(lists, found, grown)
        lists = fresh
    else:
        if not passes(comps, vecs, threshold, recall):
            log.warning("the lists are short of the recall after %d rounds; all vectors of a label are compared", rounds)
            comps = materialise(all_components(vecs, threshold), "components")
    counts = whole_components(comps, vecs, threshold)
    rows = df.select(F.col(key).cast("long").alias("vec_id"))
    # Each class by its links; one that is in no component is linked to its own copies only.
    of_class = vecs.select("space", "v", F.col("vec_id").alias("id"), "n").join(comps, "id", "left").join(counts.withColumnRenamed("vec_id", "id"), "id", "left")
    of_class = of_class.select("space", "v", F.coalesce("component_id", "id").alias("component_id"), F.coalesce("n_links", F.col("n") - 1).alias("n_links"))
    one = every.join(of_class, ["space", "v"]).select("vec_id", "component_id", "n_links")
    out = rows.join(one, "vec_id", "left").select("vec_id", F.coalesce("n_links", F.lit(0)).cast("long").alias("n_links"), F.coalesce("component_id", "vec_id").alias("component_id"))
    return out.withColumn("kept", F.coalesce(F.col("vec_id") == F.col("component_id"), F.lit(True)))


def op10_embedding_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_duplicates(table(spark, sf_dir, "embeddings"))
