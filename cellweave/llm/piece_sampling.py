"""Sampled segmentations over a SentencePiece vocabulary: forward filtering, backward sampling, lossless decoding."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from cellweave.llm.common import mix64, slices, text_or_empty, tidy, worker_cache

SPACE = "▁"  # the vocabulary's sign for a space
FALLBACK_WEIGHT = 1e-3  # of spelling a character as bytes, where no piece has it
LONGEST = 64  # characters of a chunk that numpy handles in rows; longer ones go one by one, in logarithms
U = np.uint64


def uniform(seed: np.ndarray, step: int) -> np.ndarray:
    """The step-th number in [0, 1) of each seed."""
    with np.errstate(over="ignore"):
        return (mix64(seed + np.full(1, step, np.uint64) * U(0x9E3779B97F4A7C15)) >> U(11)).astype(np.float64) * 2.0**-53


class PieceLattice:
    """The pieces of a model as a trie in numpy arrays, with a weight for each.

    The weight of a piece falls with its rank r in the model as (r + 10) ** -sharpness: the models of the merge kind
    have ranks for scores and no probabilities.
    """

    def __init__(self, path: str, sharpness: float = 1.0):
        import sentencepiece

        sp = sentencepiece.SentencePieceProcessor(model_file=path)
        n = sp.get_piece_size()
        self.pieces = [sp.id_to_piece(i) for i in range(n)]
        usable = [i for i in range(n) if not (sp.is_unknown(i) or sp.is_control(i) or sp.is_byte(i) or sp.is_unused(i))]
        self.byte0 = next(i for i in range(n) if sp.is_byte(i))
        self.is_byte = np.array([sp.is_byte(i) for i in range(n)])
        order = sorted(usable, key=lambda i: (-sp.get_score(i), i))
        self.weight = np.zeros(n)
        self.weight[order] = (np.arange(len(order)) + 10.0) ** -sharpness
        self.by_text = {self.pieces[i]: i for i in usable}
        self.longest = max(map(len, self.by_text), default=1)
        self._trie()
        # Decoding: the string of each piece, and of bytes as themselves.
        self.spelt = [p.replace(SPACE, " ") for p in self.pieces]

    def _trie(self) -> None:
        letters = sorted({c for p in self.by_text for c in p})
        self.code = np.zeros(0x110000, np.int32)
        self.code[[ord(c) for c in letters]] = np.arange(1, len(letters) + 1)
        code = {c: i + 1 for i, c in enumerate(letters)}
        children: list[dict[int, int]] = [{}]
        piece = [-1]
        for p, i in self.by_text.items():
            at = 0
            for c in p:
                nxt = children[at].get(code[c])
                if nxt is None:
                    nxt = children[at][code[c]] = len(children)
                    children.append({})
                    piece.append(-1)
                at = nxt
            piece[at] = i
        # Steps of the trie in an open hash table: state * width + code leads to a state.
        self.width = len(letters) + 1
        step = {s * self.width + c: t for s, kids in enumerate(children) for c, t in kids.items()}
        self.shift = U(64 - max(4, (16 * len(step)).bit_length()))
        size = 1 << (64 - int(self.shift))
        self.key, self.next = np.full(size + 256, -1, np.int64), np.zeros(size + 256, np.int32)
        keys, to = np.fromiter(step, np.int64, len(step)), np.fromiter(step.values(), np.int32, len(step))
        slot = self._slot(keys)
        while len(keys):
            _, lead = np.unique(slot, return_index=True)
            lead = lead[self.key[slot[lead]] == -1]
            self.key[slot[lead]], self.next[slot[lead]] = keys[lead], to[lead]
            rest = np.ones(len(keys), bool)
            rest[lead] = False
            keys, to, slot = keys[rest], to[rest], slot[rest] + 1
        self.piece = np.array(piece, np.int32)

    def _slot(self, keys: np.ndarray) -> np.ndarray:
        with np.errstate(over="ignore"):
            return ((keys.astype(np.uint64) * U(0x9E3779B97F4A7C15)) >> self.shift).astype(np.int64)

    def walk(self, state: np.ndarray, code: np.ndarray) -> np.ndarray:
        """The next states, -1 where the trie has none."""
        keys = state.astype(np.int64) * self.width + code
        slot = self._slot(keys)
        found = self.key[slot]
        out = np.where(found == keys, self.next[slot], -1)
        left = np.flatnonzero((found != keys) & (found != -1))
        while len(left):
            slot[left] += 1
            found = self.key[slot[left]]
            hit = found == keys[left]
            out[left[hit]] = self.next[slot[left[hit]]]
            left = left[~hit & (found != -1)]
        return out

    def edges(self, codes: np.ndarray, points: np.ndarray):
        """codes, points: (n, L) of chunks of one length. Returns ids (n, L, M): the piece that starts at a place with a length, or -1."""
        n, size = codes.shape
        most = min(self.longest, size)
        ids = np.full((n, size, most), -1, np.int32)
        row, start = (a.ravel() for a in np.indices((n, size)))
        state = np.zeros(n * size, np.int32)
        for k in range(most):
            here = start + k
            ok = here < size
            row, start, state, here = row[ok], start[ok], state[ok], here[ok]
            state = self.walk(state, codes[row, here])
            ok = state >= 0
            row, start, state = row[ok], start[ok], state[ok]
            ids[row, start, k] = self.piece[state]
        bare = ids[:, :, 0] < 0  # no piece of one character: bytes, as one edge; below -1 is the character itself
        ids[:, :, 0][bare] = -2 - points[bare]
        return ids

    def sample_rows(self, codes: np.ndarray, points: np.ndarray, seed: np.ndarray, chunk: np.ndarray):
        """One segmentation for each occurrence: chunk[i] is its row, seed[i] its random number.

        Returns (occurrence, steps from the end, id) of each piece, unordered.
        """
        ids = self.edges(codes, points)
        n, size, most = ids.shape
        w = np.where(ids >= 0, self.weight[np.maximum(ids, 0)], np.where(ids < -1, FALLBACK_WEIGHT, 0.0))
        alpha = np.zeros((n, size + 1))
        alpha[:, 0] = 1
        into = np.zeros((n, size + 1, most))
        for j in range(1, size + 1):
            for k in range(min(most, j)):
                into[:, j, k] = alpha[:, j - k - 1] * w[:, j - k - 1, k]
            alpha[:, j] = into[:, j].sum(axis=1)
        cdf = np.cumsum(into, axis=2)
        cdf /= np.where(alpha > 0, alpha, 1)[:, :, None]
        cdf[:, :, -1] = 1.0
        at = np.full(len(chunk), size, np.int64)
        who = np.arange(len(chunk))
        found = []
        step = 0
        while len(who):
            u = uniform(seed[who], step)
            k = (cdf[chunk[who], at[who]] <= u[:, None]).sum(axis=1)
            at[who] -= k + 1
            found.append((who, np.full(len(who), step), ids[chunk[who], at[who], k]))
            who = who[at[who] > 0]
            step += 1
        return tuple(np.concatenate(x) for x in zip(*found))

    def sample_long(self, text: str, seed: int) -> list[int]:
        """The same for one long chunk, in logarithms."""
        n = len(text)
        alpha = np.full(n + 1, -np.inf)
        alpha[0] = 0
        into: list[list[tuple[float, int, int]]] = [[] for _ in range(n + 1)]
        for i in range(n):
            alpha[i] = alpha[i] if i == 0 else np.logaddexp.reduce([x[0] for x in into[i]])
            single = False
            for k in range(1, min(self.longest, n - i) + 1):
                p = self.by_text.get(text[i : i + k].replace(SPACE, "\0").replace(" ", SPACE))
                if p is not None:
                    single |= k == 1
                    into[i + k].append((alpha[i] + np.log(self.weight[p]), i, p))
            if not single:
                into[i + 1].append((alpha[i] + np.log(FALLBACK_WEIGHT), i, -2 - ord(text[i])))
        out, j, step = [], n, 0
        while j:
            logs = np.array([x[0] for x in into[j]])
            cdf = np.cumsum(np.exp(logs - np.logaddexp.reduce(logs)))
            u = float(uniform(np.array([seed], np.uint64), step)[0])
            _, j, p = into[j][min(int((cdf <= u).sum()), len(logs) - 1)]
            out.append(p)
            step += 1
        return out[::-1]

    def encode(self, texts: list[str], keys: np.ndarray, rows: int = 2048) -> list[np.ndarray]:
        """Ids of one sampled segmentation of each text; keys: 64-bit numbers that fix the sample of each text.

        A text is cut before each space or line end; pieces do not cross these places, so chunks are segmented by
        themselves, and equal ones in a batch share a lattice.
        """
        import re

        cut = re.compile("\n| *[^ \n]+| +")
        chunks: list[str] = []
        bounds = [0]
        for t in texts:
            if t:
                chunks += cut.findall(" " + t)
            bounds.append(len(chunks))
        if not chunks:
            return [np.zeros(0, np.int32) for _ in texts]
        words = list(dict.fromkeys(chunks))
        number = dict(zip(words, range(len(words))))
        kind = np.fromiter(map(number.__getitem__, chunks), np.int64, len(chunks))
        owner = np.repeat(np.arange(len(texts)), np.diff(bounds))
        with np.errstate(over="ignore"):
            seed = mix64(keys[owner] + np.arange(len(chunks)).astype(np.uint64) * U(0xD1B54A32D192ED03) - np.array(bounds[:-1], np.uint64)[owner] * U(0xD1B54A32D192ED03))
        sizes = np.fromiter(map(len, words), np.int64, len(words))
        by_kind = np.argsort(kind, kind="stable")
        first = np.searchsorted(kind[by_kind], np.arange(len(words) + 1))
        got_chunk, got_step, got_id = [], [], []
        order = np.argsort(sizes, kind="stable")
        i = 0
        while i < len(order):
            size = int(sizes[order[i]])
            if size > LONGEST:
                break
            end = int(np.searchsorted(sizes[order], size, side="right"))
            end = min(end, i + max(rows * 12 // size, 64))
            some = order[i:end]
            points = np.frombuffer("".join(words[j] for j in some).encode("utf-32-le", "surrogatepass"), np.uint32).reshape(-1, size).astype(np.int64)
            shown = np.where(points == 32, ord(SPACE), np.where(points == ord(SPACE), 0, points))  # a literal sign is spelt in bytes
            count = first[some + 1] - first[some]
            at = np.repeat(first[some] - (np.cumsum(count) - count), count) + np.arange(int(count.sum()))
            where = by_kind[at]
            who, step, ids = self.sample_rows(self.code[shown], points, seed[where], np.repeat(np.arange(len(some)), count))
            got_chunk.append(where[who])
            got_step.append(step)
            got_id.append(ids)
            i = end
        for j in order[i:]:
            for where in by_kind[first[j] : first[j + 1]]:
                ids = self.sample_long(words[j], int(seed[where]))
                got_chunk.append(np.full(len(ids), where))
                got_step.append(np.arange(len(ids))[::-1])
                got_id.append(np.array(ids, np.int64))
        chunk, step, ids = np.concatenate(got_chunk), np.concatenate(got_step), np.concatenate(got_id).astype(np.int64)
        count = np.bincount(chunk, minlength=len(chunks))
        offset = np.cumsum(count) - count
        flat = np.empty(len(ids), np.int64)
        flat[offset[chunk] + count[chunk] - 1 - step] = ids
        ends = np.append(0, np.cumsum(count))[np.array(bounds)]
        return [self.spell(flat[a:b]) for a, b in zip(ends[:-1], ends[1:])]

    def spell(self, ids: np.ndarray) -> np.ndarray:
        """Characters without a piece become the ids of their bytes."""
        bare = np.flatnonzero(ids < 0)
        if not len(bare):
            return ids.astype(np.int32)
        ascii_ = -2 - ids[bare]
        if (ascii_ < 128).all():
            ids[bare] = self.byte0 + ascii_
            return ids.astype(np.int32)
        out, last = [], 0
        for i in bare:
            out.append(ids[last:i])
            out.append(self.byte0 + np.frombuffer(chr(-2 - int(ids[i])).encode("utf-8", "surrogatepass"), np.uint8).astype(np.int64))
            last = i + 1
        return np.concatenate([*out, ids[last:]]).astype(np.int32)

    def decode(self, ids: np.ndarray) -> str:
        """The text that was encoded, exactly."""
        bytes_at = np.flatnonzero(self.is_byte[ids])
        spelt = self.spelt
        if not len(bytes_at):
            return "".join([spelt[i] for i in ids.tolist()])[1:]
        out, last, pending = [], 0, []
        listed = ids.tolist()
        for i in bytes_at.tolist():
            if i > last and pending:
                out.append(bytes(pending).decode("utf-8", "surrogatepass"))
                pending = []
            out += [spelt[j] for j in listed[last:i]]
            pending.append(listed[i] - self.byte0)
            last = i + 1
        out.append(bytes(pending).decode("utf-8", "surrogatepass"))
        out += [spelt[j] for j in listed[last:]]
        return "".join(out)[1:]


def _lattice(path: str, sharpness: float) -> PieceLattice:
    cache = worker_cache()
    key = ("lattice", path, sharpness)
    if key not in cache:
        cache[key] = PieceLattice(path, sharpness)
    return cache[key]


def sample_pieces(docs: DataFrame, model_path: str, key_cols: list[str], text_col: str = "text", seed: int = 11, sharpness: float = 1.0, check: bool = True) -> DataFrame:
    """key_cols, piece_ids, ids_sha256 and lossless by row of docs.

    The sample hangs on the row's key, the seed and the text alone, not on partitions or reruns. A null or empty text
    has no pieces; repeated rows give equal rows; a null key is a key; an empty table gives none. Very long words are
    handled one by one. lossless: decoding gave the very text back (null without check). Other columns are not read.
    """
    held = docs.select(F.struct(*key_cols).alias("key"), F.xxhash64(F.lit(seed), *key_cols).alias("h"), text_or_empty(text_col).alias("text"))

    def run(batches):
        import hashlib

        import pyarrow as pa

        lattice = _lattice(model_path, sharpness)
        for batch in batches:
            for part in slices(batch, 1 << 20):
                texts = part.column("text").to_pylist()
                found = lattice.encode(texts, np.asarray(part.column("h").to_numpy(zero_copy_only=False)).astype(np.int64).view(np.uint64))
                bounds = np.append(0, np.cumsum([len(x) for x in found])).astype(np.int32)
                ids = pa.ListArray.from_arrays(pa.array(bounds), pa.array(np.concatenate(found) if found else np.zeros(0, np.int32)))
                digest = [hashlib.sha256(x.astype("<i4").tobytes()).hexdigest() for x in found]
                same = [lattice.decode(x) == t for x, t in zip(found, texts)] if check else [None] * len(texts)
                yield pa.RecordBatch.from_arrays([part.column("key"), ids, pa.array(digest), pa.array(same, pa.bool_())], ["key", "piece_ids", "ids_sha256", "lossless"])

    schema = f"key {held.schema['key'].dataType.simpleString()}, piece_ids array<int>, ids_sha256 string, lossless boolean"
    out = held.mapInArrow(tidy(run), schema)
    return out.select(*[F.col("key").getField(c).alias(c) for c in key_cols], "piece_ids", "ids_sha256", "lossless")


def decode_pieces(encoded: DataFrame, model_path: str, key_cols: list[str], ids_col: str = "piece_ids") -> DataFrame:
    """key_cols and text: the inverse of sample_pieces. A null list gives the empty text."""
    held = encoded.select(F.struct(*key_cols).alias("key"), F.coalesce(F.col(ids_col), F.array().cast("array<int>")).alias("ids"))

    def run(batches):
        import pyarrow as pa

        lattice = _lattice(model_path, 1.0)
        for batch in batches:
            texts = [lattice.decode(np.array(x, np.int32)) for x in batch.column("ids").to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column("key"), pa.array(texts, pa.string())], ["key", "text"])

    out = held.mapInArrow(tidy(run), f"key {held.schema['key'].dataType.simpleString()}, text string")
    return out.select(*[F.col("key").getField(c).alias(c) for c in key_cols], "text")


def op7_piece_sampling(spark: SparkSession, sf_dir: str) -> DataFrame:
    """doc_id, n_pieces, ids_sha256, lossless, piece_ids."""
    from cellweave import _tokenizer_assets

    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    out = sample_pieces(docs, _tokenizer_assets.path("piece_bpe_32k.model"), ["doc_id"])
    return out.select("doc_id", F.size("piece_ids").cast("long").alias("n_pieces"), "ids_sha256", "lossless", "piece_ids")
