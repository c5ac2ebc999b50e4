"""Substring dedup: paragraphs and anchored passages that repeat are found, verified, classed and cut out but for the first."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from cellweave.llm.common import arrow_text, bitmap_bits, components, likely_among, may_hold, mix64, own_names, repeats, settle, slices, text_or_empty, tidy, word_table
from cellweave.llm.minhash import Bands, masks, minima, near_duplicates, signed_columns

SIGNED = 5  # words from which a paragraph is compared by its shingles; shorter ones repeat if equal
PASSAGE = 20  # words of an anchored passage
REACH = 32  # places that one anchor at least stands among: any PASSAGE + REACH - 1 equal words share a passage
BANDS = Bands.tuned(similarity=0.8, recall=0.999, rows=4)
U = np.uint64
OCCURRENCE = ("key", "proof", "doc_id", "text_hash", "start", "end")
PLACES = "kind int, key long, proof long, doc_id long, text_hash long, start long, end long, keys array<long>, sketch binary"


def sliding(x: np.ndarray, width: int, best) -> np.ndarray:
    """best (minimum or maximum) over each run of `width` values, a power of two."""
    step = 1
    while step < width:
        x = best(x[:-step], x[step:])
        step *= 2
    return x


def fold(hashes: np.ndarray, begin: np.ndarray, width: int, factor: int) -> np.ndarray:
    """Hashes of runs of `width` words from each place."""
    out = np.zeros(len(begin), np.uint64)
    with np.errstate(over="ignore"):
        for k in range(width):
            out = out * U(factor) + hashes[begin + k]
    return mix64(out)


def anchors(hashes: np.ndarray, texts: np.ndarray) -> np.ndarray:
    """Places where passages begin: those whose next five words hash lowest among REACH neighbouring places of the text.

    What is chosen hangs on the words nearby alone, so equal passages are cut alike wherever they stand.
    """
    n = len(hashes)
    if n < PASSAGE:
        return np.zeros(0, np.int64)
    begin = np.arange(n - PASSAGE + 1)
    begin = begin[texts[begin] == texts[begin + PASSAGE - 1]]
    if not len(begin):
        return begin
    gram = fold(hashes, begin, 5, 0x9E3779B97F4A7C15) >> U(1)
    # REACH empty places between texts keep their anchors apart.
    place = np.arange(len(begin)) + REACH * (1 + np.cumsum(np.append(0, np.diff(texts[begin]) != 0)))
    flat = np.full(int(place[-1]) + REACH + 1, np.iinfo(np.uint64).max, np.uint64)
    flat[place] = gram
    low = sliding(flat, REACH, np.minimum)
    high = sliding(np.concatenate([np.zeros(REACH - 1, np.uint64), np.where(low == flat.max(), U(0), low), np.zeros(REACH - 1, np.uint64)]), REACH, np.maximum)
    return begin[high[place] == gram]


def paragraphs(data: np.ndarray, starts: np.ndarray, texts: np.ndarray, shortest: int):
    """First word and count of words of each paragraph of `shortest` or more words: each line, and in texts with blank lines each block of several lines between them."""
    if not len(starts):
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    line_ends = np.flatnonzero(data == 10)
    line = np.searchsorted(line_ends, starts)
    new_text = np.append(True, np.diff(texts) != 0)
    new_line = new_text | np.append(True, np.diff(line) != 0)
    new_block = new_text | np.append(True, np.diff(line) > 1)
    first, block = np.flatnonzero(new_line), np.flatnonzero(new_block)
    count, size = np.diff(np.append(first, len(starts))), np.diff(np.append(block, len(starts)))
    parted = np.bincount(texts, new_block & ~new_text) > 0
    several = (size > count[np.searchsorted(first, block)]) & parted[texts[block]]
    first, count = np.concatenate([first, block[several]]), np.concatenate([count, size[several]])
    return first[count >= shortest], count[count >= shortest]


def paragraph_keys(hashes: np.ndarray, first: np.ndarray, count: np.ndarray):
    """Two independent 64-bit hashes of the words of each paragraph."""
    bounds = np.cumsum(count) - count
    inside = np.arange(int(count.sum())) - np.repeat(bounds, count)
    words, place = hashes[np.repeat(first, count) + inside], inside.astype(np.uint64) + U(1)
    with np.errstate(over="ignore"):
        key = mix64(np.add.reduceat(mix64(words + place * U(0x9E3779B97F4A7C15)), bounds))
        proof = mix64(np.add.reduceat(mix64(words ^ (place * U(0xC2B2AE3D27D4EB4F))), bounds))
    return key, proof


def grams(hashes: np.ndarray, first: np.ndarray, count: np.ndarray):
    """Shingle hashes, runs of SIGNED words, of paragraphs of that many words or more, and where each paragraph's begin, with the end."""
    size = count - SIGNED + 1
    bounds = np.append(0, np.cumsum(size))
    begin = np.arange(int(bounds[-1])) - np.repeat(bounds[:-1], size) + np.repeat(first, size)
    return fold(hashes, begin, SIGNED, 0x9E3779B97F4A7C15), bounds


class Words:
    """The words of a batch's texts."""

    def __init__(self, part):
        buffer, offsets = arrow_text(part.column("text"))
        self.data = buffer[int(offsets[0]) : int(offsets[-1])]
        self.starts, self.ends, self.hashes, self.texts = word_table(buffer, offsets)
        self.bounds = (offsets - offsets[0]).astype(np.int64)

    def points(self, at: np.ndarray, owner: np.ndarray) -> np.ndarray:
        """Code points before byte `at` in the text `owner`."""
        before = np.append(0, np.cumsum((self.data & 0xC0) != 0x80))
        return before[at] - before[self.bounds[owner]]


def places(docs: DataFrame, bands: Bands, shortest: int = 1) -> DataFrame:
    """Occurrences: of anchored passages (kind 1) and of paragraphs (kind 2), with code-point spans in the whole text; and, once by
    paragraph of SIGNED or more words in a task, its band keys and sketch (kind 3, key and these alone).

    key and proof are independent 64-bit hashes of the words; equal in both, passages count as equal.
    """

    def run(batches):
        import pyarrow as pa

        mask = masks(bands.hashes)
        seen: set[int] = set()
        for batch in batches:
            for part in slices(batch, 1 << 18):
                w = Words(part)
                begin = anchors(w.hashes, w.texts)
                rows = [(1, fold(w.hashes, begin, PASSAGE, 0x9E3779B97F4A7C15), fold(w.hashes, begin, PASSAGE, 0xC2B2AE3D27D4EB4F), begin, begin + PASSAGE - 1)]
                first, count = paragraphs(w.data, w.starts, w.texts, shortest)
                fresh = []
                if len(first):
                    key, proof = paragraph_keys(w.hashes, first, count)
                    rows.append((2, key, proof, first, first + count - 1))
                    for i, k in enumerate(np.where(count >= SIGNED, key, U(0)).view(np.int64).tolist()):
                        if k and k not in seen:
                            seen.add(k)
                            fresh.append(i)
                for kind, key_, proof_, a, b in rows:
                    owner = w.texts[a]
                    take, none = pa.array(owner), pa.nulls(len(a))
                    spans = [pa.array(w.points(w.starts[a], owner)), pa.array(w.points(w.ends[b], owner))]
                    yield pa.RecordBatch.from_arrays(
                        [pa.array(np.full(len(a), kind, np.int32)), pa.array(key_.view(np.int64)), pa.array(proof_.view(np.int64)), part.column("doc_id").take(take), part.column("text_hash").take(take), *spans, none.cast(pa.list_(pa.int64())), none.cast(pa.binary())],
                        schema=named,
                    )
                if fresh:
                    low = minima(*grams(w.hashes, first[fresh], count[fresh]), mask)
                    none = pa.nulls(len(fresh), pa.int64())
                    yield pa.RecordBatch.from_arrays([pa.array(np.full(len(fresh), 3, np.int32)), pa.array(key[fresh].view(np.int64)), *[none] * 5, *signed_columns(low, bands)], schema=named)

    import pyarrow as pa

    named = pa.schema([("kind", pa.int32()), *[(c, pa.int64()) for c in ("key", "proof", "doc_id", "text_hash", "start", "end")], ("keys", pa.list_(pa.int64())), ("sketch", pa.binary())])
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.xxhash64(text_or_empty()).alias("text_hash"), text_or_empty().alias("text"))
    return rows.mapInArrow(tidy(run), PLACES)


def paragraph_sets(docs: DataFrame, wanted: DataFrame, shortest: int = 1) -> DataFrame:
    """uid and shingles (sorted hashes) of the wanted paragraphs; uid is the key that `places` gives them. The workers get a bitmap of what is wanted, of fixed size."""
    bits = bitmap_bits(wanted, "uid")

    def run(batches):
        import pyarrow as pa

        seen: set[int] = set()
        for batch in batches:
            for part in slices(batch, 1 << 18):
                w = Words(part)
                first, count = paragraphs(w.data, w.starts, w.texts, max(shortest, SIGNED))
                if not len(first):
                    continue
                key = paragraph_keys(w.hashes, first, count)[0]
                fresh = []
                for i in np.flatnonzero(may_hold(bits, key)).tolist():
                    if (k := int(key[i])) not in seen:
                        seen.add(k)
                        fresh.append(i)
                if fresh:
                    hashes, bounds = grams(w.hashes, first[fresh], count[fresh])
                    sets = [np.unique(hashes[a:b]) for a, b in zip(bounds[:-1], bounds[1:])]
                    ends = np.append(0, np.cumsum([len(x) for x in sets])).astype(np.int32)
                    yield pa.RecordBatch.from_arrays([pa.array(key[fresh].view(np.int64)), pa.ListArray.from_arrays(pa.array(ends), pa.array(np.concatenate(sets).view(np.int64)))], ["uid", "shingles"])

    found = docs.select(text_or_empty().alias("text")).mapInArrow(tidy(run), "uid long, shingles array<long>")
    return found.join(wanted, "uid", "left_semi").dropDuplicates(["uid"])


RUNS = "text_hash long, first_hash long, itself boolean, start long, end long"


def equal_runs(matches: DataFrame, docs: DataFrame, share: int = 256) -> DataFrame:
    """text_hash, first_hash, itself, start, end: the maximal runs of equal words around the matches (text_hash, start, first_hash, first_start).

    Each match grows left and right, word by word, until the texts differ or one of them ends. Runs of a text on its own
    places, which only other copies of it may lose, are marked `itself`. A keeper that many texts meet is sent in as many
    copies as they have shares of `share`, so it is no hot key.
    """
    listed = matches.select("text_hash", "first_hash", "start", "first_start").distinct().groupBy("text_hash", "first_hash").agg(F.collect_list("start").alias("at"), F.collect_list("first_start").alias("first_at"))
    listed = settle(listed, "matches")
    parts = listed.groupBy("first_hash").agg(F.ceil(F.count("*") / F.lit(share)).cast("int").alias("parts"))
    ends = listed.select(F.col("text_hash").alias("h")).union(listed.select(F.col("first_hash").alias("h"))).distinct()
    held = docs.select(F.xxhash64(text_or_empty()).alias("h"), text_or_empty().alias("text"))
    held = settle(likely_among(held, "h", ends, "h").join(ends, "h", "left_semi").dropDuplicates(["h"]), "matched-texts")
    keepers = held.join(parts, F.col("h") == F.col("first_hash")).select("first_hash", F.explode(F.sequence(F.lit(0), F.col("parts") - 1)).alias("part"), F.col("text").alias("first_text"))
    dealt = listed.join(parts, "first_hash").withColumn("part", F.pmod(F.xxhash64("text_hash"), F.col("parts")).cast("int"))
    both = dealt.join(held.withColumnRenamed("h", "text_hash"), "text_hash").join(keepers, ["first_hash", "part"])

    def words(column):
        """Per text of the column: bounds in the words; and of all words their hashes and their first and last code points."""
        buffer, offsets = arrow_text(column)
        base = int(offsets[0])
        starts, ends, hashes, texts = word_table(buffer, offsets)
        points = np.append(0, np.cumsum((buffer[base : int(offsets[-1])] & 0xC0) != 0x80))
        origin = points[offsets[:-1] - base]
        return np.searchsorted(texts, np.arange(len(column) + 1)), hashes, points[starts] - origin[texts], points[ends] - origin[texts]

    def run(batches):
        import pyarrow as pa

        for batch in batches:
            for some in slices(batch, 1 << 19):
                for part in slices(some, 1 << 19, "first_text"):
                    bounds, hashes, begin, end = words(part.column("text"))
                    first_bounds, first_hashes, first_begin, _ = words(part.column("first_text"))
                    out = []
                    for row, (text, first, at, first_at) in enumerate(zip(*[part.column(c).to_pylist() for c in ("text_hash", "first_hash", "at", "first_at")])):
                        a, b = bounds[row : row + 2]
                        c, d = first_bounds[row : row + 2]
                        x, y = hashes[a:b], first_hashes[c:d]
                        i, j = np.searchsorted(begin[a:b], at), np.searchsorted(first_begin[c:d], first_at)
                        for shift in np.unique(i - j).tolist():
                            low, high = max(shift, 0), min(len(x), len(y) + shift)
                            differ = np.concatenate([[low - 1], low + np.flatnonzero(x[low:high] != y[low - shift : high - shift]), [high]])
                            gap = np.unique(np.searchsorted(differ, i[i - j == shift]))
                            for left, right in zip(differ[gap - 1] + 1, differ[gap] - 1):
                                out.append((text, first, text == first and shift == 0, int(begin[a + left]), int(end[a + right])))
                    columns = list(zip(*out)) if out else [[]] * 5
                    types = [pa.int64(), pa.int64(), pa.bool_(), pa.int64(), pa.int64()]
                    yield pa.RecordBatch.from_arrays([pa.array(v, t) for v, t in zip(columns, types)], ["text_hash", "first_hash", "itself", "start", "end"])

    return both.select("text_hash", "first_hash", "at", "first_at", "text", "first_text").mapInArrow(tidy(run), RUNS)


def repeated_spans(docs: DataFrame, bands: Bands = BANDS, shortest: int = 1) -> DataFrame:
    """doc_id, text_hash, start, end, keeper (the doc_id that keeps the passage) of each passage or paragraph to be cut.

    Passages of PASSAGE words at anchors count as repeated if equal in all words, and are cut with all the words around
    them that equal the keeper's; paragraphs are
    lines, and blocks of lines between blank ones, of `shortest` or more words. Those of SIGNED or more join by MinHash bands
    tuned for high recall, exact Jaccard and components, shorter ones if their words are equal. The first occurrence, by
    doc_id, stays. Any PASSAGE + REACH - 1 = 51 words that occur twice share a passage, wherever they stand in their lines.
    """
    found = settle(places(docs, bands, shortest), "places")
    exact = repeats(found.where("kind = 1").select(*OCCURRENCE), ["key", "proof"])
    signed = found.where("kind = 3").select(F.col("key").alias("uid"), "keys", "sketch")
    near = near_duplicates(signed, lambda wanted: paragraph_sets(docs, wanted, shortest), bands, "paragraphs")
    lines = found.where("kind = 2").select(*OCCURRENCE).join(near.select(F.col("uid").alias("key"), "root"), "key", "left").withColumn("class", F.coalesce("root", "key"))
    fuzzy = repeats(lines.select("class", "doc_id", "text_hash", "start", "end"), ["class"])
    cut = ~(F.col("doc_id").eqNullSafe(F.col("first_doc")) & (F.col("text_hash") == F.col("first_hash")) & (F.col("start") == F.col("first_start")))
    matched = exact.where(cut)
    runs = equal_runs(matched, docs)
    own = F.col("doc_id").eqNullSafe(F.col("first_doc")) & (F.col("text_hash") == F.col("first_hash"))
    whole = matched.select("doc_id", "text_hash", "first_doc", "first_hash").distinct().join(runs, ["text_hash", "first_hash"]).where(~(own & F.col("itself")))
    both = [x.select("doc_id", "text_hash", "start", "end", F.col("first_doc").alias("keeper")) for x in (whole, fuzzy.where(cut))]
    return both[0].unionByName(both[1])


def merged_spans(spans: DataFrame) -> DataFrame:
    """doc_id, text_hash, spans (disjoint, sorted), keeper (the smallest) by text."""
    listed = spans.groupBy("doc_id", "text_hash").agg(F.array_sort(F.collect_set(F.struct("start", "end"))).alias("all"), F.min("keeper").alias("keeper"))

    def add(out, s):
        last = F.element_at(out, -1)
        joined = F.concat(F.slice(out, 1, F.size(out) - 1), F.array(F.struct(last["start"].alias("start"), F.greatest(last["end"], s["end"]).alias("end"))))
        return F.when((F.size(out) > 0) & (F.try_element_at(out, F.lit(-1))["end"] >= s["start"]), joined).otherwise(F.concat(out, F.array(s)))

    empty = F.array().cast("array<struct<start:bigint,end:bigint>>")
    return listed.select("doc_id", "text_hash", F.aggregate("all", empty, add).alias("spans"), "keeper")


def dedup_passages(docs: DataFrame, bands: Bands = BANDS, shortest: int = 1) -> DataFrame:
    """doc_id, class_id, n_cut, chars_cut, spans (array of start, end in code points, end exclusive), text_hash by row of docs.

    class_id is the smallest doc_id that is connected by shared passages. Null text is empty and has no passages; rows that
    repeat id and text are one document and share its spans; documents without repeats are their own class; an empty
    table gives none; of the other columns none is read. `cut_spans` removes the spans.
    """
    spans = settle(repeated_spans(docs, bands, shortest), "spans")
    merged = merged_spans(spans)
    linked = components(spans.select(F.col("doc_id").alias("a"), F.col("keeper").alias("b")), "documents")
    rows = docs.select("doc_id", F.xxhash64(text_or_empty()).alias("text_hash"))
    out = rows.join(merged.withColumnRenamed("doc_id", "_d").withColumnRenamed("text_hash", "_h"), F.col("doc_id").eqNullSafe(F.col("_d")) & (F.col("text_hash") == F.col("_h")), "left")
    out = out.join(linked, F.col("doc_id") == F.col("node"), "left")
    spans_ = F.coalesce("spans", F.array().cast("array<struct<start:bigint,end:bigint>>"))
    chars = F.aggregate(spans_, F.lit(0).cast("long"), lambda a, s: a + s["end"] - s["start"])
    return out.select("doc_id", F.coalesce("root", "doc_id").alias("class_id"), F.size(spans_).cast("long").alias("n_cut"), chars.alias("chars_cut"), spans_.alias("spans"), "text_hash")


def cut_spans(docs: DataFrame, decided: DataFrame) -> DataFrame:
    """docs with the spans of dedup_passages cut out of text; columns as in docs."""
    o = own_names(docs)
    spans = decided.where("n_cut > 0").select(F.col("doc_id").alias(f"{o}d"), F.col("text_hash").alias(f"{o}h"), F.col("spans").alias(f"{o}s")).dropDuplicates([f"{o}d", f"{o}h"])
    joined = docs.withColumn(f"{o}t", F.xxhash64(text_or_empty())).join(spans, F.col("doc_id").eqNullSafe(F.col(f"{o}d")) & (F.col(f"{o}t") == F.col(f"{o}h")), "left")
    ends = F.concat(F.array(F.lit(0).cast("long")), F.transform(f"{o}s", lambda s: s["end"]))
    begins = F.concat(F.transform(f"{o}s", lambda s: s["start"]), F.array(F.char_length("text").cast("long")))
    kept = F.zip_with(ends, begins, lambda a, b: F.substring(F.col("text"), (a + 1).cast("int"), (b - a).cast("int")))
    text = F.when(F.col(f"{o}s").isNull(), F.col("text")).otherwise(F.array_join(kept, ""))
    return joined.select(*[text.alias("text") if c == "text" else F.col(c) for c in docs.columns])


def op5_passage_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """doc_id, class_id, n_cut, chars_cut, cut_spans (start:end, comma-joined)."""
    out = dedup_passages(spark.read.parquet(f"{sf_dir}/documents.parquet"))
    shown = F.array_join(F.transform("spans", lambda s: F.concat_ws(":", s["start"].cast("string"), s["end"].cast("string"))), ",")
    return out.select("doc_id", "class_id", "n_cut", "chars_cut", shown.alias("cut_spans"))
