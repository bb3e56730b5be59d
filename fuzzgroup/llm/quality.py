"""Quality: a byte-level convolutional network in numpy.

Each byte becomes three learned numbers and a flag of repetition nearby. Learned filters slide over eight bytes
in steps of four; chunks of 256 bytes that overlap by a quarter cover the whole text; each filter is max-pooled over
a chunk. The mean and the maximum over chunks go into one logistic output.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import load, pieces, text_buffer, texts
from .labelled import sample

#: Filters, bytes of a filter and of its step, learned numbers of a byte, lags at which repetition is looked for.
FILTERS, WIDTH, STEP, DEEP, LAGS = 16, 8, 4, 3, range(3, 21)
#: Steps of a pooling group; a chunk is four groups, and the next one begins three groups on.
GROUP, CHUNK, HOP = 16, 4, 3
#: Passes over the training sample, texts of a step, rate, seed, rows of the sample, threshold.
PASSES, BATCH, RATE, SEED, ROWS, THRESHOLD = 6, 32, 0.01, 5, 3000, 0.3
SPAN = GROUP * STEP


def laid_out(buf: np.ndarray, offs: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Texts one after the other, each padded with zeros to whole groups; repetition flags; groups before each text."""
    size = np.diff(offs)
    groups = -(-size // SPAN)
    before = np.concatenate([[0], np.cumsum(groups)])
    out = np.zeros(before[-1] * SPAN + WIDTH, np.uint8)
    out[np.arange(len(buf)) + np.repeat(before[:-1] * SPAN - offs[:-1], size)] = buf
    gram = out[:-3].astype(np.uint32)
    for k in (1, 2, 3):
        gram |= out[k : len(out) - 3 + k].astype(np.uint32) << np.uint32(8 * k)
    flag = np.zeros(len(out), bool)
    for lag in LAGS:
        flag[lag : len(gram)] |= gram[lag:] == gram[:-lag]
    return out, flag & (out > 0), before


class Network:
    def __init__(self, seed: int = SEED) -> None:
        r = np.random.default_rng(seed)
        k = WIDTH * (DEEP + 1)
        self.p = {
            "e": r.normal(0, 0.5, (256, DEEP)), "w": r.normal(0, 0.3, (k, FILTERS)), "b": np.zeros(FILTERS),
            "mean": r.normal(0, 0.3, FILTERS), "max": r.normal(0, 0.3, FILTERS), "c": np.zeros(1),
        }
        self.p = {n: x.astype(np.float32) for n, x in self.p.items()}
        self.p["e"][0] = 0

    def forward(self, buf: np.ndarray, offs: np.ndarray) -> dict:
        p = self.p
        data, flag, before = laid_out(buf, offs)
        x = np.empty((len(data), DEEP + 1), np.float32)
        x[:, :DEEP] = p["e"][data]
        x[:, DEEP] = flag
        steps = before[-1] * GROUP
        patch = np.lib.stride_tricks.as_strided(x, (steps, WIDTH * (DEEP + 1)), (x.strides[0] * STEP, x.strides[1]))
        z = (patch @ p["w"] + p["b"]).reshape(-1, GROUP, FILTERS)
        group = z.max(1) if steps else np.zeros((0, FILTERS), np.float32)
        n = np.diff(before)
        chunks = np.maximum(-(-(n - 1) // HOP), 1) * (n > 0)
        at = np.concatenate([[0], np.cumsum(chunks)])
        first = np.repeat(before[:-1] - HOP * at[:-1], chunks) + HOP * np.arange(at[-1])
        own = np.minimum(first[:, None] + np.arange(CHUNK), np.repeat(before[1:], chunks)[:, None] - 1)
        pooled = group[own]
        h = np.maximum(pooled.max(1), 0) if len(own) else np.zeros((0, FILTERS), np.float32)
        mean, top = np.zeros((len(n), FILTERS), h.dtype), np.zeros((len(n), FILTERS), h.dtype)
        some = np.flatnonzero(chunks)
        if len(some):
            mean[some] = np.add.reduceat(h, at[some]) / chunks[some][:, None]
            top[some] = np.maximum.reduceat(h, at[some])
        logit = mean @ p["mean"] + top @ p["max"] + p["c"][0]
        return {"p": 1 / (1 + np.exp(-np.clip(logit, -30, 30))), "mean": mean, "top": top, "h": h, "own": own, "pooled": pooled, "z": z, "patch": patch, "data": data, "chunks": chunks}

    def backward(self, f: dict, g: np.ndarray) -> dict[str, np.ndarray]:
        """Gradients, given those of the logits: only the position that won each pooling has a share."""
        p = self.p
        doc = np.repeat(np.arange(len(g)), f["chunks"])
        first = (f["h"] == f["top"][doc]).astype(np.float64)
        ties = np.zeros((len(g), FILTERS))  # neighbours share a group, and with it their maximum
        np.add.at(ties, doc, first)
        dh = (g / np.maximum(f["chunks"], 1))[doc][:, None] * p["mean"] + g[doc][:, None] * p["max"] * (first / np.maximum(ties, 1)[doc])
        dh *= f["h"] > 0
        win = np.take_along_axis(f["own"], f["pooled"].argmax(1), 1)
        step = f["z"][win, :, np.arange(FILTERS)].argmax(2)
        pos = (win * GROUP + step).astype(np.int64)
        patch = f["patch"][pos]
        d = (dh[..., None] * p["w"].T[None]).reshape(*pos.shape, WIDTH, DEEP + 1)[..., :DEEP]
        e = np.zeros_like(p["e"])
        seen = f["data"][pos[..., None] * STEP + np.arange(WIDTH)]
        np.add.at(e, seen.reshape(-1), d.reshape(-1, DEEP))
        e[0] = 0
        return {"e": e, "w": np.einsum("cf,cfk->kf", dh, patch), "b": dh.sum(0), "mean": g @ f["mean"], "max": g @ f["top"], "c": g.sum(keepdims=True)}

    def fit(self, texts_: list[str], labels: list[int]) -> Network:
        raw, y = [t.encode() for t in texts_], np.array(labels, np.float32)
        if len(set(labels)) < 2:
            self.p["mean"][:], self.p["max"][:] = 0, 0
            self.p["c"][0] = 4.0 * (2 * (labels[0] if labels else 1) - 1)
            return self
        weight = np.where(y == 1, 0.5 / y.mean(), 0.5 / (1 - y.mean()))
        r, m, v, t = np.random.default_rng(SEED), {}, {}, 0
        for turn in range(PASSES):
            by = r.permutation(len(raw))
            for at in range(0, len(by), BATCH):
                own = by[at : at + BATCH]
                buf = np.frombuffer(b"".join([raw[i] for i in own]), np.uint8)
                offs = np.concatenate([[0], np.cumsum([len(raw[i]) for i in own])])
                f = self.forward(buf, offs)
                grads = self.backward(f, (f["p"] - y[own]) * weight[own] / len(own))
                t += 1
                rate = RATE * (1 - turn / PASSES)
                for name, g in grads.items():
                    m[name] = 0.9 * m.get(name, 0) + 0.1 * g
                    v[name] = 0.999 * v.get(name, 0) + 0.001 * g * g
                    self.p[name] -= (rate * (m[name] / (1 - 0.9**t)) / (np.sqrt(v[name] / (1 - 0.999**t)) + 1e-8)).astype(np.float32)
        return self

    def score(self, column: pa.Array) -> np.ndarray:
        buf, offs = text_buffer(column)
        return self.forward(buf, offs)["p"].astype(np.float64)


def held_out(modulus: int = 5):
    """Whether crc32 of the id as text leaves no remainder; a null id counts as an empty text, which leaves none."""
    return F.crc32(F.coalesce(F.col("doc_id").cast("string"), F.lit("")).cast("binary")) % modulus == 0


def fit_quality(docs: DataFrame, labels: DataFrame, label: str = "quality") -> Network:
    """The network, fitted on at most ROWS labelled documents that are not held out."""
    return Network().fit(*sample(docs, labels, label, ~held_out(), ROWS))


def score_quality(docs: DataFrame, network: Network, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per row of `docs`: doc_id, held_out, score (higher: better), predicted (1 from THRESHOLD on).

    A null text is empty and scores as the network's output without any chunk; a null id stays null; repeated rows
    are each scored; no rows give no rows; other columns are ignored. Only the text is an input of the score.
    """

    def run(batches):
        for batch in pieces(batches, most=1 << 20):
            s = network.score(batch.column("text"))
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("held_out"), pa.array(s), pa.array((s >= THRESHOLD).astype(np.int32))], names=["doc_id", "held_out", "score", "predicted"])

    rows = texts(docs, id_col, text_col).withColumn("held_out", held_out()).select("doc_id", "held_out", "text")
    return rows.mapInArrow(run, "doc_id long, held_out boolean, score double, predicted int")


def op4_quality(spark, sf_dir):
    docs = load(spark, sf_dir, "documents")
    return score_quality(docs, fit_quality(docs, load(spark, sf_dir, "labels")))
