"""Jaccard self-join of word n-gram sets by T-occurrence search.

Two sets link when ``100 * intersection >= percent * union``; that needs a
document to share at least T = ceil(percent * n / 100) of its n shingles. Its
inverted lists are divided by one global order, rare shingles first: the n - T
+ 1 shortest are merged, the T - 1 longest are only probed by binary search,
and only for documents that the merge found.

1. A sketch of fixed size counts all shingles; it gives the order. A wrong
   count costs time, never a result.
2. Equal sets become one class, so copies are compared once.
3. Every document asks the short lists among those it merges, of up to ``LIST``
   documents: a heap merges them, and what stands in too few of them to reach the
   overlap is left. The others are probed in whole sets.
4. Longer lists among those it merges are cut into blocks, each searched by
   itself in a task (DivideSkip within the block); links that connect nothing new
   are left out. That connects most of what belongs together. Then only documents
   outside a list's largest component meet the other blocks of it: a list of f
   documents, r of them outside, makes f * r / BLOCK rows and not f * f / BLOCK.
5. Connected components of the links, then of the classes' members.

No list, candidate or partner is capped. Shingles are 64-bit hashes and are
compared as such. A long list is probed from the candidate's side, by searching
the query's shingles in the candidate's sorted set: the same tests, and no task
holds a list. Where a list is long and falls into many components that don't link
(texts that are almost wholly made of the same frequent passages, and yet differ
by more than the threshold allows) its rows still grow with r * f.

Defined results: null text and text without words have the empty set, linked
with nothing; fewer words than a shingle make one shingle; a null doc_id has a
row with a null component; rows that repeat a doc_id belong to one component.
"""

from __future__ import annotations

import heapq
import itertools
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
import zstandard
from pyspark.sql import Column, DataFrame, SparkSession, functions as F

from .common import bounded_batches, connected_components, drained, materialise, release, slices, table, text_view
from .words import shingle_sets

WIDTH, PERCENT = 4, 85
#: Counters of the sketch (their logarithms are broadcast: a byte each), and segments in which they travel.
SKETCH_BITS, SEGMENTS = 22, 64
#: Documents of a short list, documents of a block beyond that and their shingles, bits of the candidates' bitmap.
LIST, BLOCK, BLOCK_SHINGLES, BITMAP = 64, 256, 1 << 17, 1 << 23
_TOP = np.uint64(64 - SKETCH_BITS)


def sets_of(b: pa.RecordBatch, width: int) -> Iterator[tuple[int, np.ndarray]]:
    data, off = text_view(b.column(1))
    for lo, hi in slices(off):
        for r, s in enumerate(shingle_sets(data[off[lo] : off[hi]], off[lo : hi + 1] - off[lo], width), lo):
            yield r, s


def shingle_weights(docs: DataFrame, width: int) -> np.ndarray:
    """A byte for each counter: the rounded, scaled logarithm of its count. Memory and traffic don't depend on the rows."""
    each = 1 << (SKETCH_BITS - 6)

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros(1 << SKETCH_BITS, np.uint32)
        for b in drained(batches):
            held: list[np.ndarray] = []
            size = 0
            for _, s in sets_of(b, width):
                held.append((s >> _TOP).astype(np.int64))
                size += len(s)
                if size > 2_000_000:
                    total += np.bincount(np.concatenate(held), minlength=len(total)).astype(np.uint32)
                    held, size = [], 0
            if held:
                total += np.bincount(np.concatenate(held), minlength=len(total)).astype(np.uint32)
        press = zstandard.ZstdCompressor(level=1)
        parts = [press.compress(total[k * each : (k + 1) * each].tobytes()) for k in range(SEGMENTS)]
        yield pa.RecordBatch.from_arrays([pa.array(range(SEGMENTS), pa.int32()), pa.array(parts, pa.binary())], ["segment", "counts"])

    def add(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total: dict[int, np.ndarray] = {}
        d = zstandard.ZstdDecompressor()
        for b in drained(batches):
            for k, c in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
                total.setdefault(k, np.zeros(each, np.int64))
                total[k] += np.frombuffer(d.decompress(c), np.uint32)
        logs = [np.minimum(255, np.rint(12 * np.log2(1 + v))).astype(np.uint8).tobytes() for v in total.values()]
        yield pa.RecordBatch.from_arrays([pa.array(list(total), pa.int32()), pa.array(logs, pa.binary())], ["segment", "counts"])

    kind = "segment int, counts binary"
    rows = docs.mapInArrow(count, kind).repartition(SEGMENTS, "segment").mapInArrow(add, kind).collect()
    out = np.zeros((SEGMENTS, each), np.uint8)
    for r in rows:
        out[r["segment"]] = np.frombuffer(r["counts"], np.uint8)
    return out.reshape(-1)


def signatures(docs: DataFrame, weights: np.ndarray, width: int, percent: int) -> DataFrame:
    """(doc_id, n, class_a, class_b, keys): set size, hash of the set, and the keys of its short lists in the global order."""
    shared = docs.sparkSession.sparkContext.broadcast(weights)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        w = shared.value
        for b in drained(batches):
            n, ca, cb, keys = [], [], [], []
            for _, s in sets_of(b, width):
                n.append(len(s))
                h = xxhash.xxh3_128_intdigest(s.tobytes())
                ca.append((h >> 64) - (1 << 63))
                cb.append((h & (2**64 - 1)) - (1 << 63))
                order = np.sort((w[(s >> _TOP).astype(np.int64)].astype(np.uint64) << np.uint64(56)) | (s >> np.uint64(8)))
                keys.append(order[: len(s) + 1 + -percent * len(s) // 100 if len(s) else 0].view(np.int64))
            cols = [b.column(0), pa.array(n, pa.int64()), pa.array(ca, pa.int64()), pa.array(cb, pa.int64()), pa.array(keys, pa.list_(pa.int64()))]
            yield pa.RecordBatch.from_arrays(cols, ["doc_id", "n", "class_a", "class_b", "keys"])

    return docs.mapInArrow(run, "doc_id long, n long, class_a long, class_b long, keys array<long>")


def whole_sets(docs: DataFrame, wanted: DataFrame, width: int) -> DataFrame:
    """(doc_id, shingles) of the wanted documents and a few more. ``wanted``: column doc.

    A bitmap of fixed size, made of the wanted ids' hashes, tells tasks which
    texts to skip; where it is full, nothing is skipped.
    """
    def place(c: str) -> Column:
        return F.pmod(F.xxhash64(c), F.lit(BITMAP)) + 1  # from 1, as the bitmap functions count

    bits = wanted.select(place("doc").alias("p")).groupBy(F.bitmap_bucket_number("p").alias("k")).agg(F.bitmap_construct_agg(F.bitmap_bit_position("p")).alias("bits")).collect()
    bitmap = np.zeros((BITMAP // 32_768, 4096), np.uint8)
    for r in bits:
        bitmap[r["k"] - 1] = np.frombuffer(r["bits"], np.uint8)
    flags = docs.sparkSession.sparkContext.broadcast(bitmap.reshape(-1))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        have = flags.value
        for b in drained(batches):
            p = b.column(2).to_numpy()
            b = b.filter(pa.array((have[p >> 3] >> (p & 7) & 1).astype(bool)))
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array([s.tobytes() for _, s in sets_of(b, width)], pa.binary())], ["doc_id", "shingles"])

    rows = docs.where("doc_id is not null").select("doc_id", "text", (place("doc_id") - 1).alias("p"))
    return rows.mapInArrow(run, "doc_id long, shingles binary")


def overlap(a: np.ndarray, b: np.ndarray, least: int) -> int:
    """How many of the smaller set's values are found in the other by binary search; stops when ``least`` is out of reach."""
    if len(a) > len(b):
        a, b = b, a
    hits, misses = 0, len(a) - least
    for lo in range(0, len(a), 256):
        part = a[lo : lo + 256]
        at = np.searchsorted(b, part)
        found = int((b[np.minimum(at, len(b) - 1)] == part).sum())
        hits += found
        misses -= len(part) - found
        if misses < 0:
            return hits
    return hits


def needed(na: int, nb: int, percent: int) -> int:
    return -(-percent * (na + nb) // (100 + percent))


class Forest:
    def __init__(self, n: int):
        self.up = list(range(n))

    def root(self, x: int) -> int:
        while self.up[x] != x:
            self.up[x] = self.up[self.up[x]]
            x = self.up[x]
        return x

    def join(self, a: int, b: int) -> bool:
        a, b = self.root(a), self.root(b)
        self.up[max(a, b)] = min(a, b)
        return a != b


def divide_skip(sets: list[np.ndarray], first: int, percent: int, known: np.ndarray | None = None) -> list[tuple[int, int]]:
    """Links among ``sets`` that connect something new: between the first ``first`` and the rest, or all if first is 0.

    ``known``: a number for each set; those of one number are connected already.

    Every query's lists are divided by length: the longest, at most T - 1, are
    kept for probes; the rest are merged by counting. Documents with T less
    the number of long lists are probed in these by binary search.
    """
    n = np.array([len(s) for s in sets], np.int64)
    owner = np.repeat(np.arange(len(sets)), n)
    flat = np.concatenate(sets)
    order = np.argsort(flat, kind="stable")  # lists one after another, documents ascending in each
    values, start, length = np.unique(flat[order], return_index=True, return_counts=True)
    docs = owner[order]
    code = np.empty(len(flat), np.int64)
    code[order] = np.repeat(np.arange(len(values)), length)
    post = np.repeat(np.arange(len(values)), length) * len(sets) + docs
    begin = np.append(0, np.cumsum(n))
    forest, out = Forest(len(sets)), []
    if known is not None:
        _, same = np.unique(known, return_inverse=True)
        lead = np.full(len(sets), -1)
        for i, c in enumerate(same.tolist()):
            if lead[c] < 0:
                lead[c] = i
            forest.join(int(lead[c]), i)
    for q in range(first or len(sets)):
        lists = code[begin[q] : begin[q + 1]]
        lists = lists[length[lists] > 1]
        t = -(-percent * int(n[q]) // 100)
        if len(lists) < t:
            continue
        lists = lists[np.argsort(length[lists], kind="stable")]
        # The usual rule for how many lists to keep out of the merge, by the longest one's length.
        long = min(t - 1, int(t / (0.05 * np.log2(1 + length[lists[-1]]) + 1)))
        short, probed = lists[: len(lists) - long], lists[len(lists) - long :]
        size = length[short]
        ends = np.cumsum(size)
        merged = docs[np.repeat(start[short] - (ends - size), size) + np.arange(int(ends[-1]))]
        count = np.bincount(merged, minlength=len(sets))
        low = max(q + 1, first)
        cand = np.flatnonzero(count[low:] >= max(1, t - long)) + low
        cand = cand[(100 * np.minimum(n[cand], n[q]) >= percent * np.maximum(n[cand], n[q]))]
        mine = forest.root(q)
        cand = np.array([c for c in cand.tolist() if forest.root(c) != mine], np.int64)
        if not len(cand):
            continue
        total = count[cand]
        if long:
            wanted = (probed[:, None] * len(sets) + cand[None, :]).ravel()
            at = np.minimum(np.searchsorted(post, wanted), len(post) - 1)
            total = total + (post[at] == wanted).reshape(long, -1).sum(0)
        for c in cand[(100 + percent) * total >= percent * (n[cand] + n[q])].tolist():
            if forest.join(q, c):
                out.append((q, c))
    return out


def short_list_pairs(few: DataFrame, percent: int) -> DataFrame:
    """(a, b) that share enough keys of short lists to link. ``few``: key, doc, n; a list has at most LIST documents.

    A document gets its short lists and merges them with a heap; how often another
    stands in them is how many of these keys the two share. Two sets that link share
    o = ``needed`` shingles. Of two documents' merged lists, the keys up to the smaller
    of their last ones are all counted, and behind that key at most T - 1 of one
    document's are left; so at least o - max(T) + 1 must be shared. A pair that also
    shares a long list may be missed here, as its count is short; the search of long
    lists finds it. Rows that repeat a doc_id only raise a count or lower the bound.
    """
    entry = F.struct(F.col("doc").alias("d"), F.col("n").cast("int").alias("m"))
    lists = few.groupBy("key").agg(F.sort_array(F.collect_list(entry)).alias("l"))
    # Every document of a list gets what stands behind it there.
    asked = lists.select(F.posexplode("l").alias("at", "q"), "l").where(F.col("at") < F.size("l") - 1)
    asked = asked.select(F.col("q.d").alias("doc"), F.col("q.m").alias("n"), F.slice("l", F.col("at") + 2, F.size("l")).alias("l"))
    fits = F.filter("l", lambda e: F.lit(percent) * F.greatest(e["m"], F.col("n")) <= F.lit(100) * F.least(e["m"], F.col("n")))
    asked = asked.withColumn("l", fits).where(F.size("l") > 0)
    rows = asked.groupBy("doc").agg(F.max("n").alias("n"), F.collect_list("l").alias("lists"))

    def merge(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in drained(batches):
            left, right = [], []
            for doc, n, lists in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), b.column(2), strict=True):
                bounds = lists.values.offsets.to_numpy()
                every = lists.values.flatten()
                docs, sizes = every.field(0).to_pylist(), every.field(1).to_pylist()
                size = dict(zip(docs, sizes, strict=True))
                at = (bounds - bounds[0]).tolist()
                merged = heapq.merge(*(docs[i:j] for i, j in itertools.pairwise(at)))
                for other, same in itertools.groupby(merged):
                    big = max(n, size[other])
                    if sum(1 for _ in same) >= max(1, needed(n, size[other], percent) + (-percent * big // 100) + 1) and other != doc:
                        # Either end may lead, so that no document leads all of its pairs.
                        left.append(other if (doc ^ other) & 1 else doc)
                        right.append(doc if (doc ^ other) & 1 else other)
            yield pa.RecordBatch.from_arrays([pa.array(left, pa.int64()), pa.array(right, pa.int64())], ["a", "b"])

    return bounded_batches(rows).mapInArrow(merge, "a long, b long")


def verified(pairs: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """(a, b) of the pairs that link."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in drained(batches):
            keep = []
            last, left = None, np.zeros(0, np.uint64)
            for a, x, y in zip(b.column(0).to_pylist(), b.column(2), b.column(3), strict=True):
                if a != last:
                    last, left = a, np.frombuffer(x.as_buffer(), np.uint64)
                right = np.frombuffer(y.as_buffer(), np.uint64)
                least = needed(len(left), len(right), percent)
                keep.append(overlap(left, right, least) >= least)
            b = b.filter(pa.array(keep, pa.bool_()))
            yield b.select([0, 1])

    right = pairs.join(sets.select(F.col("doc_id").alias("b"), F.col("shingles").alias("sb")), "b")
    both = right.join(sets.select(F.col("doc_id").alias("a"), F.col("shingles").alias("sa")), "a")
    return both.select("a", "b", "sa", "sb").mapInArrow(run, "a long, b long")


def in_blocks(rows: DataFrame, by: list[str], size: str) -> DataFrame:
    """``rows`` plus ``size``, the blocks of its group, and own, the block of its document: by documents and by shingles."""
    some = F.greatest(F.ceil(F.count("*") / F.lit(BLOCK)), F.ceil(F.sum(F.col("n").cast("long")) / F.lit(BLOCK_SHINGLES))).cast("int")
    return rows.join(rows.groupBy(*by).agg(some.alias(size)), by).withColumn("own", F.pmod(F.xxhash64(*by, "doc"), F.col(size)).cast("int"))


def searched(units: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """(a, b): links that connect something new in each unit. ``units``: key, i, j, second, doc, known.

    The rest of a unit, where it has ``second`` documents, is compared with these only.
    """
    spark = units.sparkSession
    parts = max(int(spark.conf.get("spark.sql.shuffle.partitions")), 1)
    filled = units.join(sets.select(F.col("doc_id").alias("doc"), "shingles"), "doc")
    # Work, not bytes, is what units cost: they stay spread over all partitions.
    rows = filled.repartition(parts, "key", "i", "j").groupBy("key", "i", "j").agg(F.sort_array(F.collect_list(F.struct("second", "doc", "known", "shingles"))).alias("m")).select("m")

    def search(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in drained(batches):
            for unit in b.column(0):
                m = unit.values
                second, doc, known = (m.field(k).to_numpy(zero_copy_only=False) for k in range(3))
                first = int((~second).sum()) if second.any() else 0
                got = divide_skip([np.frombuffer(x.as_buffer(), np.uint64) for x in m.field(3)], first, percent, known) if len(doc) > 1 and (first or not second.all()) else []
                yield pa.RecordBatch.from_arrays([pa.array(doc[[x for x, _ in got]], pa.int64()), pa.array(doc[[y for _, y in got]], pa.int64())], ["a", "b"])

    return bounded_batches(rows).mapInArrow(search, "a long, b long")


def links_within_blocks(long: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """(a, b) from lists of more than LIST documents, block by block. ``long``: key, doc, n."""
    own = in_blocks(long, ["key"], "blocks")
    return searched(own.select("key", F.col("own").alias("i"), F.col("own").alias("j"), F.lit(False).alias("second"), "doc", F.col("doc").alias("known")), sets, percent)


def links_across_blocks(long: DataFrame, comps: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """(a, b) between documents of a list that no link has connected yet.

    The documents outside the list's largest component (minor ones) meet each other and those of
    that component, block against block. A list that is one component makes no rows.
    """
    placed = long.join(comps.select(F.col("id").alias("doc"), "component_id"), "doc", "left").select("key", "doc", "n", F.coalesce("component_id", "doc").alias("known"))
    sizes = placed.groupBy("key", "known").agg(F.count("*").alias("c"))
    largest = sizes.groupBy("key").agg(F.max_by("known", F.struct("c", "known")).alias("top"), F.count("*").alias("many")).where("many > 1").select("key", "top")
    open_ = placed.join(largest, "key")
    minor = in_blocks(open_.where("known <> top"), ["key"], "minors")
    major = in_blocks(open_.where("known = top"), ["key"], "majors")
    minors, majors = minor.select("key", "minors").distinct(), major.select("key", "majors").distinct()
    col = ["key", "i", "j", "second", "doc", "known"]
    # Units (i, j) of two minor blocks, i <= j; units (i, -1 - j) of a minor and a major block.
    each = minor.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("minors") - 1)))
    among = each.select("key", F.least("own", "other").alias("i"), F.greatest("own", "other").alias("j"), (F.col("own") > F.col("other")).alias("second"), "doc", "known")
    out = minor.join(majors, "key").withColumn("other", F.explode(F.sequence(F.lit(0), F.col("majors") - 1))).select("key", F.col("own").alias("i"), (-1 - F.col("other")).alias("j"), F.lit(False).alias("second"), "doc", "known")
    back = major.join(minors, "key").withColumn("other", F.explode(F.sequence(F.lit(0), F.col("minors") - 1))).select("key", F.col("other").alias("i"), (-1 - F.col("own")).alias("j"), F.lit(True).alias("second"), "doc", "known")
    return searched(among.select(*col).unionByName(out.select(*col)).unionByName(back.select(*col)), sets, percent)


def similar_documents(df: DataFrame, text: str = "text", key: str = "doc_id", width: int = WIDTH, percent: int = PERCENT) -> DataFrame:
    """(doc_id, n_shingles, component_id): a row for each row of ``df``."""
    docs = bounded_batches(df).select(F.col(key).cast("long").alias("doc_id"), F.col(text).alias("text"))
    weights = shingle_weights(docs, width)
    whole = materialise(signatures(docs, weights, width, percent), "signatures")
    sig = materialise(whole.drop("keys"), "rows")
    filled = sig.where("n > 0 and doc_id is not null")
    classes = materialise(filled.groupBy("class_a", "class_b").agg(F.min("doc_id").alias("rep")), "classes")
    # Rows that repeat a doc_id with different texts keep their own sets, and meet again in the components.
    first = classes.select("class_a", "class_b", F.col("rep").alias("doc_id"))
    reps = whole.where("n > 0 and doc_id is not null").join(first, ["class_a", "class_b", "doc_id"], "left_semi").dropDuplicates(["doc_id", "class_a", "class_b"])
    reps = materialise(reps.select("doc_id", "n", "keys"), "representatives")
    release(whole)
    postings = reps.select(F.explode("keys").alias("key"), F.col("doc_id").alias("doc"), F.col("n").cast("int").alias("n"))
    lists = postings.groupBy("key").agg(F.count("*").alias("f")).where("f > 1")
    shared = materialise(postings.join(lists, "key"), "postings")
    pairs = materialise(short_list_pairs(shared.where(F.col("f") <= LIST).select("key", "doc", "n"), percent), "pairs")
    release(reps)
    long = shared.where(F.col("f") > LIST).select("key", "doc", "n")
    wanted = pairs.select(F.col("a").alias("doc")).union(pairs.select("b")).union(long.select("doc"))
    sets = materialise(whole_sets(docs, wanted, width).dropDuplicates(["doc_id", "shingles"]), "sets")
    some = materialise(verified(pairs, sets, percent).unionByName(links_within_blocks(long, sets, percent)), "links")
    near = materialise(connected_components(some), "components")
    more = materialise(links_across_blocks(long, near, sets, percent), "links")
    if more.isEmpty():
        found = near
    else:
        stars = near.select(F.col("id").alias("a"), F.col("component_id").alias("b"))
        found = materialise(connected_components(stars.unionByName(more)), "components")
    release(pairs, sets, shared, some, more)
    # A doc_id's component: the smallest over its rows' classes (more than one only if a doc_id repeats).
    member = filled.join(classes, ["class_a", "class_b"]).select("doc_id", F.col("rep").alias("id")).join(found, "id", "left").select("doc_id", F.coalesce("component_id", "id").alias("component_id"))
    rows = sig.select("doc_id", F.col("n").alias("n_shingles"))
    one = member.groupBy("doc_id").agg(F.min("component_id").alias("component_id"))
    return rows.join(one, "doc_id", "left").select("doc_id", "n_shingles", F.coalesce("component_id", "doc_id").alias("component_id"))


def op8_ngram_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return similar_documents(table(spark, sf_dir, "documents"))
