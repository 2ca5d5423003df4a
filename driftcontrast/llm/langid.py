"""Language identification by a bidirectional gated recurrent network over bytes, trained in numpy.

A text is cut into windows of WINDOW bytes that cover all of it. In each window one gated recurrent unit reads
forwards and one backwards; a softmax over both states labels every byte, and a document's probabilities are the mean
over its bytes. Thousands of windows are read side by side, so that each step is a few array operations.

Training is backpropagation through time on windows of a bounded sample of rows outside the held-out fold (SAMPLE_ROWS
whole texts, chosen by a hash of doc_id). The model has a fixed size and goes to the tasks with their code.

Null texts and texts without a letter are `und` with score 0. Where no labelled row can be learned from, so is all.
"""

from __future__ import annotations

import re

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from driftcontrast.llm.common import add_columns, field, held_out, octets, some, table

UNKNOWN = "und"
WINDOW = 96
HIDDEN = 8
SAMPLE_ROWS = 3000
#: Training: windows in a batch, steps, length of a training window, rate.
BATCH, STEPS, TRAIN_WINDOW, RATE = 256, 260, 48, 0.02
#: Windows that are read side by side.
SIDE = 2048

_LOWER = bytes(c + 32 if 0x41 <= c <= 0x5A else c for c in range(256))
_LETTER = re.compile(r"[^\W\d_]")


def sigmoid(x: np.ndarray) -> np.ndarray:
    np.negative(x, out=x)
    np.exp(x, out=x)
    x += 1
    return np.reciprocal(x, out=x)


class Direction:
    """One gated recurrent unit. table: what each byte adds to update gate, reset gate and candidate."""

    NAMES = ("table", "gates", "candidate", "bias")

    def __init__(self, rng: np.random.Generator, hidden: int):
        h = hidden
        self.table = rng.normal(0, 0.3, (256, 3 * h)).astype(np.float32)
        self.gates = rng.normal(0, 1 / np.sqrt(h), (h, 2 * h)).astype(np.float32)
        self.candidate = rng.normal(0, 1 / np.sqrt(h), (h, h)).astype(np.float32)
        self.bias = np.zeros(h, np.float32)  # of the candidate's recurrent part

    def forward(self, x: np.ndarray, keep: list | None = None) -> np.ndarray:
        """States after each step. x: bytes, (steps, windows). keep: gets what the backward pass needs."""
        h = len(self.bias)
        out = np.empty((len(x), x.shape[1], h), np.float32)
        state = np.zeros((x.shape[1], h), np.float32)
        for t, row in enumerate(x):
            seen = self.table[row]
            zr = state @ self.gates
            zr += seen[:, : 2 * h]
            sigmoid(zr)
            z, r = zr[:, :h], zr[:, h:]
            u = state @ self.candidate
            u += self.bias
            c = np.tanh(seen[:, 2 * h :] + r * u)
            new = out[t]
            np.subtract(state, c, out=new)
            new *= z
            new += c
            if keep is not None:
                keep.append((row, state, z, r, u, c))
            state = new
        return out

    def backward(self, keep: list, grad: np.ndarray) -> dict[str, np.ndarray]:
        """Gradients, by backpropagation through time. grad: of the loss by each state."""
        h = len(self.bias)
        out = {n: np.zeros_like(getattr(self, n)) for n in self.NAMES}
        rows, parts = [], []
        down = np.zeros_like(grad[0])
        for (row, state, z, r, u, c), g in zip(reversed(keep), grad[::-1], strict=True):
            d = down + g
            dc = d * (1 - z) * (1 - c * c)
            dz = d * (state - c) * z * (1 - z)
            dr = dc * u * r * (1 - r)
            du = dc * r
            dzr = np.concatenate([dz, dr], 1)
            down = d * z + dzr @ self.gates.T + du @ self.candidate.T
            out["gates"] += state.T @ dzr
            out["candidate"] += state.T @ du
            out["bias"] += du.sum(0)
            rows.append(row)
            parts.append(np.concatenate([dzr, dc], 1))
        rows_, parts_ = np.concatenate(rows), np.concatenate(parts)
        order = np.argsort(rows_, kind="stable")
        first = np.flatnonzero(np.diff(rows_[order], prepend=-1))
        out["table"][rows_[order][first]] = np.add.reduceat(parts_[order], first, 0)
        assert parts_.shape[1] == 3 * h
        return out


class Network:
    """Both directions and the softmax over their states."""

    def __init__(self, labels: list[str], hidden: int = HIDDEN, seed: int = 11):
        rng = np.random.default_rng(seed)
        self.labels = labels
        self.ahead, self.back = Direction(rng, hidden), Direction(rng, hidden)
        self.out = rng.normal(0, 0.3, (2 * hidden, len(labels))).astype(np.float32)
        self.shift = np.zeros(len(labels), np.float32)

    def parameters(self) -> dict[str, np.ndarray]:
        own = {f"{d}.{n}": getattr(getattr(self, d), n) for d in ("ahead", "back") for n in Direction.NAMES}
        return own | {"out": self.out, "shift": self.shift}

    def states(self, x: np.ndarray, keep: tuple[list, list] | None = None) -> np.ndarray:
        a, b = keep or (None, None)
        return np.concatenate([self.ahead.forward(x, a), self.back.forward(x[::-1], b)[::-1]], 2)

    def positions(self, x: np.ndarray) -> np.ndarray:
        """Probabilities of each label at each byte: (steps, windows, labels)."""
        z = self.states(x) @ self.out
        z += self.shift
        z -= z.max(2, keepdims=True)
        np.exp(z, out=z)
        z /= z.sum(2, keepdims=True)
        return z

    def gradients(self, x: np.ndarray, y: np.ndarray, mask: np.ndarray) -> tuple[float, dict[str, np.ndarray]]:
        """Loss and gradients where every byte (mask: that counts) of a window has the window's label."""
        keep = ([], [])
        s = self.states(x, keep)
        z = s @ self.out + self.shift
        z -= z.max(2, keepdims=True)
        p = np.exp(z)
        p /= p.sum(2, keepdims=True)
        n = max(1.0, float(mask.sum()))
        own = np.take_along_axis(p, np.broadcast_to(y[None, :, None], (*x.shape, 1)), 2)[:, :, 0]
        loss = float(-(np.log(own + 1e-9) * mask).sum() / n)
        d = p.copy()
        d[:, np.arange(len(y)), y] -= 1
        d *= (mask / n)[:, :, None]
        flat_s, flat_d = s.reshape(-1, s.shape[2]), d.reshape(-1, d.shape[2])
        up = (flat_d @ self.out.T).reshape(s.shape).astype(np.float32)
        h = s.shape[2] // 2
        out = {"out": flat_s.T @ flat_d, "shift": flat_d.sum(0)}
        for name, part, kept in (("ahead", up[:, :, :h], keep[0]), ("back", up[::-1, :, h:], keep[1])):
            out |= {f"{name}.{k}": v for k, v in getattr(self, name).backward(kept, part).items()}
        return loss, out

    def pooled(self, texts: list[bytes]) -> np.ndarray:
        """The mean of the bytes' probabilities for each text; texts are cut into windows and read side by side."""
        raw = b"".join(texts).translate(_LOWER)
        size = np.array([len(t) for t in texts], np.int64)
        many = -(-size // WINDOW)
        owner = np.repeat(np.arange(len(texts)), many)
        begin = np.repeat(np.cumsum(size) - size, many) + (np.arange(many.sum()) - np.repeat(np.cumsum(many) - many, many)) * WINDOW
        end = np.repeat(np.cumsum(size), many)
        data = np.frombuffer(raw + bytes(WINDOW), np.uint8)
        total = np.zeros((len(texts), len(self.labels)))
        for k in range(0, len(owner), SIDE):
            at = begin[k : k + SIDE, None] + np.arange(WINDOW)
            mask = at < end[k : k + SIDE, None]
            x = np.where(mask, data[at], 0).T
            p = self.positions(np.ascontiguousarray(x))
            p *= mask.T[:, :, None]
            np.add.at(total, owner[k : k + SIDE], p.sum(0))
        return total / np.maximum(size, 1)[:, None]


def train(rows: list[tuple[bytes, str]], steps: int = STEPS, seed: int = 5) -> Network | None:
    """Adam over random windows of the rows; labels weigh the same however many rows they have."""
    rows = [(t.translate(_LOWER), y) for t, y in rows if t.strip()]
    if not rows:
        return None
    labels = sorted({y for _, y in rows})
    net, rng = Network(labels), np.random.default_rng(seed)
    by = [[t for t, y in rows if y == label] for label in labels]
    moments = {k: (np.zeros_like(v), np.zeros_like(v)) for k, v in net.parameters().items()}
    for step in range(1, steps + 1):
        y = rng.integers(0, len(labels), BATCH)
        x = np.zeros((BATCH, TRAIN_WINDOW), np.uint8)
        mask = np.zeros((BATCH, TRAIN_WINDOW), np.float32)
        for i, k in enumerate(y):
            t = by[k][rng.integers(len(by[k]))]
            at = rng.integers(0, max(1, len(t) - TRAIN_WINDOW + 1))
            part = np.frombuffer(t[at : at + TRAIN_WINDOW], np.uint8)
            x[i, : len(part)], mask[i, : len(part)] = part, 1
        _, grads = net.gradients(np.ascontiguousarray(x.T), y, mask.T)
        norm = np.sqrt(sum(float((g * g).sum()) for g in grads.values()))
        rate = RATE * min(1.0, 2.0 * (1 - (step - 1) / steps))
        for k, v in net.parameters().items():
            g = grads[k] * min(1.0, 1.0 / (norm + 1e-9))
            m, s = moments[k]
            m += 0.1 * (g - m)
            s += 0.01 * (g * g - s)
            v -= (rate * (m / (1 - 0.9**step)) / (np.sqrt(s / (1 - 0.99**step)) + 1e-8)).astype(v.dtype)
    return net


def sample(docs: DataFrame, rows: int = SAMPLE_ROWS) -> list[tuple[bytes, str]]:
    """At most so many labelled texts outside the held-out fold, whole, chosen by a hash of doc_id."""
    known = docs.where("text is not null and lang is not null and doc_id is not null").where(~held_out())
    chosen = some(known.select("doc_id", "text", "lang"), rows, "doc_id", 2)
    return [(r.text.encode(), r.lang) for r in chosen.orderBy("doc_id", "text", "lang").collect()]  # at most SAMPLE_ROWS rows


def with_language(docs: DataFrame, net: Network | None, drop: tuple[str, ...] = ()) -> DataFrame:
    """docs with lang_pred and score."""

    def work(batch: pa.RecordBatch) -> list:
        texts = batch.column("text").to_pylist()
        good = [net is not None and t is not None and _LETTER.search(t) is not None for t in texts]
        raw = [t if g else b"" for t, g in zip(octets(batch, "text"), good, strict=True)]
        if not any(good):
            return [[UNKNOWN] * len(texts), [0.0] * len(texts)]
        p = net.pooled(raw)
        best = p.argmax(1)
        names = [net.labels[k] if g else UNKNOWN for k, g in zip(best, good, strict=True)]
        return [names, [float(min(1.0, s)) if g else 0.0 for s, g in zip(p.max(1), good, strict=True)]]

    return add_columns(docs, lambda: work, [field("lang_pred", "string"), field("score", "double")], drop=drop)


def op4_language(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text", "lang")
    net = train(sample(docs))
    found = with_language(docs.select("doc_id", "text"), net, drop=("text",))
    return found.select("doc_id", held_out().alias("held_out"), "lang_pred", "score")
