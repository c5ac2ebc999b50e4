"""Language identification: a bidirectional gated recurrent network over bytes, trained in numpy."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from cellweave.llm.common import arrow_text, slices, tidy

WINDOW = 96  # bytes that the network reads as one sequence
PAD = 256
UNKNOWN = "und"


class ByteGRU:
    """Two gated recurrent layers, one from each end, and a softmax over languages at every byte.

    Arrays are stacked by direction first. The padding symbol shuts the update gate, so a padded end leaves the state as it is.
    """

    def __init__(self, langs: list[str], hidden: int = 12, seed: int = 0):
        rng = np.random.default_rng(seed)
        n, c = hidden, len(langs)
        self.langs, self.hidden = list(langs), n
        f = lambda *shape, by: (rng.standard_normal(shape) / np.sqrt(by)).astype(np.float32)
        self.p = {"E": f(2, 257, 3 * n, by=n), "U": f(2, n, 3 * n, by=n), "V": f(2 * n, c, by=2 * n), "c": np.zeros(c, np.float32)}
        self.close()

    def close(self) -> None:
        self.p["E"][:, PAD] = 0
        self.p["E"][:, PAD, self.hidden : 2 * self.hidden] = 40.0

    def states(self, x: np.ndarray, keep: list | None = None) -> np.ndarray:
        """x: bytes (T, B). Returns (T, B, 2 * hidden); keep gets what the backward pass needs."""
        n, (t, b) = self.hidden, x.shape
        e, u = self.p["E"], self.p["U"]
        h = np.zeros((2, b, n), np.float32)
        out = np.empty((t, b, 2 * n), np.float32)
        a = np.empty((2, b, 3 * n), np.float32)
        for s in range(t):
            np.take(e[0], x[s], axis=0, out=a[0], mode="clip")
            np.take(e[1], x[t - 1 - s], axis=0, out=a[1], mode="clip")
            g = h @ u
            rz = a[..., : 2 * n] + g[..., : 2 * n]
            rz *= 0.5
            np.tanh(rz, out=rz)
            rz *= 0.5
            rz += 0.5
            r, z, gn = rz[..., :n], rz[..., n:], g[..., 2 * n :]
            new = r * gn
            new += a[..., 2 * n :]
            np.tanh(new, out=new)
            if keep is not None:
                keep.append((h, r, z, new, gn))
            h = new + z * (h - new)
            out[s, :, :n] = h[0]
            out[t - 1 - s, :, n:] = h[1]
        return out

    def probabilities(self, x: np.ndarray) -> np.ndarray:
        """Of each language at each position, (T, B, languages)."""
        y = self.states(x) @ self.p["V"] + self.p["c"]
        y -= y.max(axis=2, keepdims=True)
        np.exp(y, out=y)
        y /= y.sum(axis=2, keepdims=True)
        return y

    def gradients(self, x: np.ndarray, label: np.ndarray) -> tuple[float, dict]:
        """Mean cross-entropy over positions and its gradients, by backpropagation through time."""
        n, (t, b) = self.hidden, x.shape
        keep: list = []
        out = self.states(x, keep)
        y = out @ self.p["V"] + self.p["c"]
        y -= y.max(axis=2, keepdims=True)
        np.exp(y, out=y)
        y /= y.sum(axis=2, keepdims=True)
        real = (x != PAD).astype(np.float32)
        total = max(float(real.sum()), 1.0)
        loss = -float((np.log(y[:, np.arange(b), label] + 1e-9) * real).sum()) / total
        y[:, np.arange(b), label] -= 1
        y *= (real / total)[..., None]
        grad = {"V": np.einsum("tbi,tbc->ic", out, y, optimize=True), "c": y.sum((0, 1))}
        back = y @ self.p["V"].T
        u = self.p["U"]
        du, dh = np.zeros_like(u), np.zeros((2, b, n), np.float32)
        da = np.empty((2, t, b, 3 * n), np.float32)
        for s in range(t - 1, -1, -1):
            h, r, z, new, gn = keep[s]
            dh[0] += back[s, :, :n]
            dh[1] += back[t - 1 - s, :, n:]
            dnew = dh * (1 - z) * (1 - new * new)
            dz = dh * (h - new) * z * (1 - z)
            dr = dnew * gn * r * (1 - r)
            dg = np.concatenate([dr, dz, dnew * r], axis=2)
            da[0, s] = np.concatenate([dr[0], dz[0], dnew[0]], axis=1)
            da[1, t - 1 - s] = np.concatenate([dr[1], dz[1], dnew[1]], axis=1)
            du += h.transpose(0, 2, 1) @ dg
            dh = dh * z + dg @ u.transpose(0, 2, 1)
        order = np.argsort(x, axis=None, kind="stable")
        seen, first = np.unique(x.ravel()[order], return_index=True)
        de = np.zeros_like(self.p["E"])
        for d in range(2):
            de[d, seen] = np.add.reduceat(da[d].reshape(t * b, 3 * n)[order], first, axis=0)
        return loss, grad | {"U": du, "E": de}

    def fit(self, x: np.ndarray, label: np.ndarray, epochs: int = 8, batch: int = 192, rate: float = 0.012, seed: int = 0) -> list[float]:
        """x: bytes (windows, T). Adam with a falling rate; returns the mean loss by epoch."""
        rng, m, v, step, losses = np.random.default_rng(seed), {}, {}, 0, []
        steps = epochs * -(-len(x) // batch)
        for _ in range(epochs):
            order, here = rng.permutation(len(x)), []
            for i in range(0, len(x), batch):
                pick = order[i : i + batch]
                loss, grad = self.gradients(np.ascontiguousarray(x[pick].T), label[pick])
                here.append(loss)
                norm = np.sqrt(sum(float((g * g).sum()) for g in grad.values()))
                step += 1
                lr = rate * (1 - 0.9 * step / steps) * np.sqrt(1 - 0.999**step) / (1 - 0.9**step)
                for k, g in grad.items():
                    g = g * min(1.0, 1.0 / (norm + 1e-9))
                    m[k] = 0.9 * m.get(k, 0) + 0.1 * g
                    v[k] = 0.999 * v.get(k, 0) + 0.001 * g * g
                    self.p[k] -= (lr * m[k] / (np.sqrt(v[k]) + 1e-8)).astype(np.float32)
                self.close()
            losses.append(float(np.mean(here)))
        return losses


def windows(buffer: np.ndarray, offsets: np.ndarray, width: int = WINDOW, chunk: int = 2048):
    """Bytes of texts in rows of `width`, the last of a text padded, a chunk of rows at a time: (uint16 rows, text of each row). So what is held does not grow with a text."""
    sizes = np.diff(offsets)
    ends = np.cumsum(-(-sizes // width))
    total = int(ends[-1]) if len(ends) else 0
    for i in range(0, total, chunk):
        row = np.arange(i, min(i + chunk, total))
        owner = np.searchsorted(ends, row, side="right")
        place = row - (ends[owner] - -(-sizes[owner] // width))
        index = (offsets[:-1][owner] + place * width)[:, None] + np.arange(width)
        real = index < offsets[1:][owner][:, None]
        rows = np.full(index.shape, PAD, np.uint16)
        rows[real] = buffer[index[real]]
        yield rows, owner


def pooled(model: ByteGRU, buffer: np.ndarray, offsets: np.ndarray):
    """Mean probability of each language over the bytes of each text, and the count of bytes that each one labels."""
    n, c = len(offsets) - 1, len(model.langs)
    total, votes = np.zeros((n, c)), np.zeros((n, c))
    for rows, who in windows(buffer, offsets):
        x = np.ascontiguousarray(rows.T)
        y = model.probabilities(x)
        real = x != PAD
        y *= real[..., None]
        best = y.argmax(axis=2)
        by_row = y.sum(axis=0, dtype=np.float64)
        for k in range(c):
            total[:, k] += np.bincount(who, by_row[:, k], n)
            votes[:, k] += np.bincount(who, ((best == k) & real).sum(axis=0), n)
    return total / np.maximum(np.diff(offsets), 1)[:, None], votes


def training_windows(docs: DataFrame, lang_col: str = "lang", text_col: str = "text", docs_per_lang: int = 240, excerpts: int = 5):
    """A bounded, class-balanced sample of labelled texts: (windows, labels, languages).

    docs_per_lang texts of every labelled language, those with the smallest text hashes, give
    `excerpts` windows each from places spread over the whole text. Nothing else of the rows is read.
    """
    usable = docs.where(F.col(lang_col).isNotNull() & F.col(text_col).rlike(r"\p{L}")).select(F.col(lang_col).alias("lang"), F.col(text_col).alias("text"))
    hashed = usable.select("lang", F.xxhash64("text").alias("h"))
    first = hashed.withColumn("rank", F.row_number().over(W.partitionBy("lang").orderBy("h"))).where(F.col("rank") <= docs_per_lang)
    chosen = [r["h"] for r in first.select("h").distinct().collect()]
    text = F.col("text")
    room = F.greatest(F.char_length(text) - WINDOW, F.lit(1))
    cuts = [F.substring(text, (F.pmod(F.xxhash64("text", F.lit(k)), room) + 1).cast("int"), F.lit(WINDOW)) for k in range(excerpts)]
    rows = usable.where(F.xxhash64("text").isin(chosen)).select("lang", F.array_distinct(F.array(*cuts)).alias("cuts")).distinct().collect() if chosen else []
    rows = sorted((r["lang"], c.encode()[:WINDOW]) for r in rows for c in r["cuts"])
    langs = sorted({lang for lang, _ in rows})
    x = np.full((len(rows), WINDOW), PAD, np.uint16)
    for i, (_, b) in enumerate(rows):
        x[i, : len(b)] = np.frombuffer(b, np.uint8)
    return x, np.array([langs.index(lang) for lang, _ in rows], dtype=np.int64), langs


def train(docs: DataFrame, seed: int = 0, **bounds) -> ByteGRU | None:
    """A model of the languages labelled in docs, or None where nothing is labelled."""
    x, y, langs = training_windows(docs, **bounds)
    if not len(x):
        return None
    model = ByteGRU(langs, seed=seed)
    model.fit(x, y, seed=seed)
    return model


def identify(docs: DataFrame, model: ByteGRU | None, key_cols: list[str], text_col: str = "text") -> DataFrame:
    """key_cols, lang_pred, score and agreement by row of docs.

    Every byte of the whole text is labelled, in windows of WINDOW bytes that the network reads each by itself; score is the mean probability of lang_pred over the bytes and agreement
    the share of bytes labelled with it. A null text, an empty one and one without letters give `und` and 0, as does a
    model of nothing. Equal texts get equal answers; repeated rows and null keys are answered row by row; an empty
    table gives an empty result; of the other columns none is read.
    """
    if model is None:
        return docs.select(*key_cols, F.lit(UNKNOWN).alias("lang_pred"), F.lit(0.0).alias("score"), F.lit(0.0).alias("agreement"))
    within = text_col in key_cols  # then the text travels once, as a part of the key
    known = F.coalesce(F.col(text_col).rlike(r"\p{L}"), F.lit(False)).alias("known")
    held = docs.select(F.struct(*key_cols).alias("key"), known, *([] if within else [F.col(text_col).alias("text")]))

    def run(batches):
        import pyarrow as pa

        langs = np.array(model.langs)
        for batch in batches:
            if within:
                batch = pa.RecordBatch.from_arrays([*batch.columns, batch.column("key").field(text_col)], [*batch.schema.names, "text"])
            for part in slices(batch, 1 << 20):
                mean, votes = pooled(model, *arrow_text(part.column("text")))
                best = mean.argmax(axis=1)
                known = np.array(part.column("known").to_pylist(), dtype=bool)
                at = np.arange(len(best))
                share = votes[at, best] / np.maximum(votes.sum(axis=1), 1)
                yield pa.RecordBatch.from_arrays(
                    [part.column("key"), pa.array(np.where(known, langs[best], UNKNOWN), pa.string()), pa.array(np.clip(np.where(known, mean[at, best], 0.0), 0, 1)), pa.array(np.where(known, share, 0.0))],
                    ["key", "lang_pred", "score", "agreement"],
                )

    schema = f"key {held.schema['key'].dataType.simpleString()}, lang_pred string, score double, agreement double"
    out = held.mapInArrow(tidy(run), schema)
    return out.select(*[F.col("key").getField(c).alias(c) for c in key_cols], "lang_pred", "score", "agreement")


def held_out(id_col: str = "doc_id"):
    """True for the quarter of ids that training never sees."""
    return F.coalesce(F.crc32(F.col(id_col).cast("string")) % 4 == 2, F.lit(False))


def op1_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    """doc_id, held_out, lang_pred, score, agreement."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    model = train(docs.where(~held_out()).select("text", "lang"))
    return identify(docs, model, ["doc_id"]).select("doc_id", held_out().alias("held_out"), "lang_pred", "score", "agreement")
