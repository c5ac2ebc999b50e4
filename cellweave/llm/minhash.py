"""Near-duplicate texts: MinHash banding for candidates, blocks of bounded size for comparison, exact Jaccard for links."""

from __future__ import annotations

import math
from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from cellweave.llm.common import arrow_text, components, likely_among, mix64, settle, shingle_hashes, slices, tidy, word_table

BLOCK = 1024  # texts of a block; a comparison job holds two blocks at most
U = np.uint64


@dataclass(frozen=True)
class Bands:
    """How candidates are found: `count` bands of `rows` minimum hashes each."""

    similarity: float
    rows: int
    count: int
    width: int = 5

    @classmethod
    def tuned(cls, similarity: float = 0.8, recall: float = 0.9995, rows: int = 8, width: int = 5) -> Bands:
        """The fewest bands of so many rows that let a pair at the very similarity meet with the wanted probability."""
        return cls(similarity, rows, math.ceil(math.log(1 - recall) / math.log(1 - similarity**rows)), width)

    @property
    def hashes(self) -> int:
        return self.rows * self.count

    @property
    def doubtful(self) -> float:
        """Estimates below this, five standard errors under the similarity, are not compared exactly."""
        return self.similarity - 5 * math.sqrt(self.similarity * (1 - self.similarity) / self.hashes)


def masks(n: int) -> np.ndarray:
    """A hash function for each: (factor, addend) rows, factors odd. Sets are ordered by h * factor + addend modulo 2^32, a
    permutation of its own for each, so that every element is the smallest about equally often and the draws are independent."""
    drawn = mix64(np.arange(1, 2 * n + 1).astype(np.uint64) * U(0x9E3779B97F4A7C15)).reshape(n, 2)
    return (drawn >> U(32)).astype(np.uint32) | np.array([1, 0], np.uint32)


def signature(hashes: np.ndarray, mask: np.ndarray) -> np.ndarray:
    """Minimum hashes of one set, one of each function."""
    h = (hashes >> U(32)).astype(np.uint32)
    factor, addend = mask[:, :1], mask[:, 1:]
    low = (h[None, :4096] * factor + addend).min(axis=1)
    for i in range(4096, len(h), 4096):
        np.minimum(low, (h[None, i : i + 4096] * factor + addend).min(axis=1), out=low)
    return low


def minima(hashes: np.ndarray, bounds: np.ndarray, mask: np.ndarray, room: int = 4096) -> np.ndarray:
    """Minimum hashes of many sets, none of them empty: a row for each; bounds: where each begins in hashes, and the end."""
    out = np.empty((len(bounds) - 1, len(mask)), np.uint32)
    factor, addend = mask[:, :1], mask[:, 1:]
    i = 0
    while i < len(out):
        j = max(i + 1, int(np.searchsorted(bounds, bounds[i] + room, side="right")) - 1)
        if j == i + 1:
            out[i] = signature(hashes[bounds[i] : bounds[j]], mask)
        else:
            h = (hashes[bounds[i] : bounds[j]] >> U(32)).astype(np.uint32)
            out[i:j] = np.minimum.reduceat(h[None] * factor + addend, bounds[i:j] - bounds[i], axis=1).T
        i = j
    return out


def shingled(batch, width: int, column: str = "text"):
    """Shingle hashes of a batch's texts, repeats included, and their bounds."""
    buffer, offsets = arrow_text(batch.column(column))
    _, _, words, texts = word_table(buffer, offsets)
    hashes, bounds, _ = shingle_hashes(words, texts, batch.num_rows, width)
    return hashes, bounds


def signed_columns(low: np.ndarray, bands: Bands):
    """Arrow columns keys (one 64-bit key a band) and sketch (a byte for each minimum hash) from rows of minimum hashes."""
    import pyarrow as pa

    key = np.broadcast_to(mix64(np.arange(bands.count).astype(np.uint64) + U(77)), (len(low), bands.count)).copy()
    with np.errstate(over="ignore"):
        for r in range(bands.rows):
            key = mix64(key * U(0xD6E8FEB86659FD93) + low[:, r :: bands.rows].astype(np.uint64))
    keys = pa.ListArray.from_arrays(pa.array(np.arange(len(low) + 1, dtype=np.int32) * bands.count), pa.array(key.ravel().view(np.int64)))
    return keys, pa.array([x.tobytes() for x in (low & 0xFF).astype(np.uint8)], pa.binary())


def signatures(units: DataFrame, bands: Bands) -> DataFrame:
    """uid, keys and sketch of units (uid, text) that have words. A text that repeats within a task is signed once there, so rows of one uid may repeat across tasks."""

    def run(batches):
        import pyarrow as pa

        mask = masks(bands.hashes)
        seen: set[int] = set()
        for batch in batches:
            fresh = []
            for i, u in enumerate(batch.column("uid").to_pylist()):
                if u not in seen:
                    seen.add(u)
                    fresh.append(i)
            for part in slices(batch.take(pa.array(fresh, pa.int64()))):
                hashes, bounds = shingled(part, bands.width)
                keep = np.flatnonzero(np.diff(bounds) > 0)
                if len(keep):
                    low = minima(hashes, np.append(bounds[keep], bounds[-1]), mask)
                    yield pa.RecordBatch.from_arrays([part.column("uid").take(pa.array(keep)), *signed_columns(low, bands)], ["uid", "keys", "sketch"])

    return units.select("uid", "text").mapInArrow(tidy(run), "uid long, keys array<long>, sketch binary")


def shingle_sets(units: DataFrame, width: int) -> DataFrame:
    """uid and its set of shingle hashes, sorted."""

    def run(batches):
        import pyarrow as pa

        for batch in batches:
            for part in slices(batch):
                hashes, bounds = shingled(part, width)
                sets = [np.unique(hashes[a:b]) for a, b in zip(bounds[:-1], bounds[1:])]
                ends = np.append(0, np.cumsum([len(s) for s in sets])).astype(np.int32)
                flat = np.concatenate(sets).view(np.int64) if sets else np.zeros(0, np.int64)
                yield pa.RecordBatch.from_arrays([part.column("uid"), pa.ListArray.from_arrays(pa.array(ends), pa.array(flat))], ["uid", "shingles"])

    return units.select("uid", "text").mapInArrow(tidy(run), "uid long, shingles array<long>")


def runs(batches, key_names: list[str]):
    """Tables of equal keys, from batches that are sorted by them."""
    import pyarrow as pa

    held: list = []
    last = None
    for batch in batches:
        if not batch.num_rows:
            continue
        keys = [np.asarray(batch.column(k).to_numpy(zero_copy_only=False)) for k in key_names]
        change = np.zeros(batch.num_rows, bool)
        for k in keys:
            change[1:] |= k[1:] != k[:-1]
        cuts = [0, *np.flatnonzero(change).tolist(), batch.num_rows]
        for a, b in zip(cuts[:-1], cuts[1:]):
            key = tuple(k[a] for k in keys)
            if key != last and held:
                yield pa.Table.from_batches(held)
                held = []
            last = key
            held.append(batch.slice(a, b - a))
    if held:
        yield pa.Table.from_batches(held)


def dealt(members: DataFrame, group: str, size: str, block: int = BLOCK) -> DataFrame:
    """Members of a group go to jobs of two blocks at most, so that every pair of the group meets in some job: adds first and second (blocks) and side."""
    blocks = F.ceil(F.col(size) / F.lit(block)).cast("int")
    own = F.pmod(F.xxhash64("uid", F.lit(5)), blocks).cast("int")
    others = F.transform(F.sequence(F.lit(0), F.col("_blocks") - 1), lambda k: F.struct(F.least(k, F.col("_own")).alias("first"), F.greatest(k, F.col("_own")).alias("second")))
    spread = members.withColumn("_blocks", blocks).withColumn("_own", own).withColumn("_job", F.explode(others))
    spread = spread.withColumn("first", F.col("_job.first")).withColumn("second", F.col("_job.second")).withColumn("side", (F.col("_own") == F.col("second")) & (F.col("first") != F.col("second")))
    spread = spread.drop("_blocks", "_own", "_job")
    keys = [group, "first", "second"]
    return spread.repartition(*keys).sortWithinPartitions(*keys)


def tree_edges(n: int, a: np.ndarray, b: np.ndarray) -> list[int]:
    """Positions of the pairs (a, b) that join what none before had joined: at most n - 1 of them."""
    up = list(range(n))

    def find(x: int) -> int:
        while up[x] != x:
            up[x] = up[up[x]]
            x = up[x]
        return x

    kept = []
    for i, (x, y) in enumerate(zip(a.tolist(), b.tolist())):
        x, y = find(x), find(y)
        if x != y:
            up[max(x, y)] = min(x, y)
            kept.append(i)
    return kept


def likely_pairs(sketches: np.ndarray, left: np.ndarray, right: np.ndarray, least: float):
    """Positions (i, j), i from left and j from right, whose estimated Jaccard is `least` or more; each unordered pair once if both are the same."""
    need = (least * (1 - 1 / 256) + 1 / 256) * sketches.shape[1]
    same = left is right
    for i, row in enumerate(left.tolist()):
        others = right[i + 1 :] if same else right
        if not len(others):
            continue
        hit = (sketches[others] == sketches[row]).sum(axis=1) >= need
        if hit.any():
            yield row, others[hit]


def bucket_edges(buckets: DataFrame, bands: Bands) -> DataFrame:
    """Edges (a, b) that connect, within each bucket (key, n, uid, sketch), the texts whose estimates are not below bands.doubtful."""
    least = bands.doubtful

    def run(batches):
        import pyarrow as pa

        for table in runs(batches, ["key", "first", "second"]):
            uid = table.column("uid").to_numpy()
            sketches = np.frombuffer(b"".join(table.column("sketch").to_pylist()), np.uint8).reshape(len(uid), -1)
            side = table.column("side").to_numpy()
            everyone = np.arange(len(uid))
            one = table.column("first")[0].as_py() == table.column("second")[0].as_py()
            left, right = (everyone, everyone) if one else (everyone[~side], everyone[side])
            found = list(likely_pairs(sketches, left, right, least))
            if not found:
                continue
            a = np.concatenate([np.full(len(js), i) for i, js in found])
            b = np.concatenate([js for _, js in found])
            kept = tree_edges(len(uid), a, b)
            yield pa.RecordBatch.from_arrays([pa.array(uid[a[kept]]), pa.array(uid[b[kept]])], ["a", "b"])

    return dealt(buckets, "key", "n").select("key", "first", "second", "side", "uid", "sketch").mapInArrow(tidy(run), "a long, b long")


def intersections(sets: list[np.ndarray], left: np.ndarray, right: np.ndarray, sketches: np.ndarray, least: float):
    """(i, j, size of the intersection) for the pairs of left and right that can be similar, from whole sets."""
    found = list(likely_pairs(sketches, left, right, least))
    total = sum(len(js) for _, js in found)
    if not total:
        return
    if total < 24 * (len(left) + len(right)):
        for i, js in found:
            for j in js.tolist():
                yield i, j, len(np.intersect1d(sets[i], sets[j], assume_unique=True))
        return
    # Many pairs: rows of shared shingles as a 0/1 matrix, multiplied in column chunks.
    sizes = np.array([len(s) for s in sets])
    codes, where = np.unique(np.concatenate(sets), return_inverse=True)
    common = np.bincount(where) > 1
    column = np.where(common, np.cumsum(common) - 1, -1)[where]
    row = np.repeat(np.arange(len(sets)), sizes)
    row, column = row[column >= 0], column[column >= 0]
    width = int(common.sum())
    order = np.argsort(column, kind="stable")
    row, column = row[order], column[order]
    shared = np.zeros((len(left), len(right)), np.float32)
    for c in range(0, width, 2048):
        a, b = np.searchsorted(column, [c, c + 2048])
        part = np.zeros((len(sets), min(2048, width - c)), np.float32)
        part[row[a:b], column[a:b] - c] = 1
        shared += part[left] @ part[right].T
    at_left = {x: k for k, x in enumerate(left.tolist())}
    at_right = {x: k for k, x in enumerate(right.tolist())}
    for i, js in found:
        line = shared[at_left[i]]
        for j in js.tolist():
            yield i, j, int(line[at_right[j]])


def exact_links(grouped: DataFrame, bands: Bands) -> DataFrame:
    """From groups (root, n, uid, sketch, shingles): rows (uid, links, other). links counts the texts of the group with exact Jaccard
    bands.similarity or more; other, where given, is one of them, and these edges connect all that links connect."""
    least, similarity = bands.doubtful, bands.similarity

    def run(batches):
        import pyarrow as pa

        for table in runs(batches, ["root", "first", "second"]):
            uid = table.column("uid").to_numpy()
            sketches = np.frombuffer(b"".join(table.column("sketch").to_pylist()), np.uint8).reshape(len(uid), -1)
            lists = table.column("shingles").combine_chunks()
            bounds, flat = lists.offsets.to_numpy(), lists.values.to_numpy().view(np.uint64)
            sets = [flat[a:b] for a, b in zip(bounds[:-1], bounds[1:])]
            side = table.column("side").to_numpy()
            everyone = np.arange(len(uid))
            one = table.column("first")[0].as_py() == table.column("second")[0].as_py()
            left, right = (everyone, everyone) if one else (everyone[~side], everyone[side])
            links = np.zeros(len(uid), np.int64)
            a, b = [], []
            for i, j, n in intersections(sets, left, right, sketches, least):
                if n >= similarity * (len(sets[i]) + len(sets[j]) - n) - 1e-9:
                    links[i] += 1
                    links[j] += 1
                    a.append(i)
                    b.append(j)
            kept = tree_edges(len(uid), np.array(a, np.int64), np.array(b, np.int64))
            some = np.flatnonzero(links)
            ends = [uid[some], uid[np.array(a, np.int64)[kept]]]
            out = [pa.array(np.concatenate(ends)), pa.array(np.concatenate([links[some], np.zeros(len(kept), np.int64)])), pa.array([None] * len(some) + uid[np.array(b, np.int64)[kept]].tolist(), pa.int64())]
            yield pa.RecordBatch.from_arrays(out, ["uid", "links", "other"])

    keep = ["root", "first", "second", "side", "uid", "sketch", "shingles"]
    return dealt(grouped, "root", "n").select(*keep).mapInArrow(tidy(run), "uid long, links long, other long")


def near_duplicates(signed: DataFrame, sets, bands: Bands, name: str = "near") -> DataFrame:
    """uid, root, links: the near-duplicate classes of what is signed (uid, keys, sketch); whatever has no link is left out. Rows of one uid may repeat.

    sets: gives uid and shingles (sorted hashes of the whole set) of, at least, the rows uid that it gets.
    Bands of minimum hashes propose; a bucket of two is a pair, a larger one is compared in blocks by its members'
    one-byte sketches, and only edges that connect leave a job, so rows stay in proportion to the members. The loose
    groups that result are compared exactly, block by block, on whole shingle sets: each link between two texts of
    similarity bands.similarity or more is counted, and their components are the classes, named by their smallest uid.
    """
    keyed = signed.select("uid", F.explode("keys").alias("key"))
    met = settle(keyed.groupBy("key").agg(F.count("*").alias("n"), F.min("uid").alias("a"), F.max("uid").alias("b")).where("a <> b"), f"{name}-buckets")
    two = met.where("n = 2").select("a", "b").distinct()
    large = met.where("n > 2").select("key", "n")
    members = settle(likely_among(keyed, "key", large, "key").distinct().join(large, "key"), f"{name}-members")
    sketched = lambda uids: likely_among(signed.select("uid", "sketch"), "uid", uids, "uid").dropDuplicates(["uid"])
    more = members.join(sketched(members), "uid")
    loose = components(two.union(bucket_edges(more, bands)), f"{name}-loose")
    sizes = loose.groupBy("root").agg(F.count("*").alias("n"))
    grouped = settle(loose.join(sizes, "root").select(F.col("node").alias("uid"), "root", "n"), f"{name}-groups")
    full = grouped.join(sketched(grouped), "uid").join(sets(grouped.select("uid")), "uid")
    links = settle(exact_links(full, bands), f"{name}-links")
    classes = components(links.where("other is not null").select(F.col("uid").alias("a"), F.col("other").alias("b")), name)
    counts = links.groupBy("uid").agg(F.sum("links").alias("links"))
    return classes.join(counts, F.col("node") == F.col("uid")).select("uid", "root", "links")


def near_texts(texts: DataFrame, bands: Bands, name: str = "near") -> DataFrame:
    """near_duplicates of whole texts (uid, text); rows of one uid have one text."""

    def sets(wanted: DataFrame) -> DataFrame:
        some = likely_among(texts.select("uid", "text"), "uid", wanted, "uid").dropDuplicates(["uid"])
        return shingle_sets(some.join(wanted, "uid", "left_semi"), bands.width)

    return near_duplicates(settle(signatures(texts, bands), f"{name}-signatures"), sets, bands, name)
