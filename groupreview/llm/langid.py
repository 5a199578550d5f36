"""Language identification with a bidirectional gated recurrent network over bytes.

The network reads every byte of a text in windows of ``WINDOW`` bytes, forwards and
backwards, labels every position with a probability per language, and a document's
probabilities are the mean over its positions. It is trained in numpy by
backpropagation through time, on the driver, from a bounded sample: for each language
one document of each of ``SAMPLE`` hash classes, and of it a slice of ``SLICE``
characters. Prediction reads whole texts and nothing but texts.

Defined cases: null texts and texts without a letter are ``und`` with score 0, as is
every text when no row is labelled; rows with a null doc_id are predicted but never
learned from; ties go to the first language by name; an empty table gives an empty
result; other columns of the input are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import bound_batches
from .textarrays import as_bytes, slices

HIDDEN, WINDOW, PAD = 8, 64, 256
SAMPLE, SLICE = 384, 256
#: Languages that are learned, those with the most rows; beyond ROWS rows in all each has fewer classes.
LANGUAGES, ROWS = 512, 12_288
EPOCHS, BATCH, RATE, SEED = 20, 256, 0.02, 7
#: Windows that are read side by side.
WIDE = 1024


def held_out(doc_id: Column) -> Column:
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % 5 == 0, F.lit(False))


@dataclass
class Direction:
    """One gated recurrent layer; rows are the gates reset, update and new, stacked."""

    inputs: np.ndarray  # (3H, 257)
    states: np.ndarray  # (3H, H)
    bias: np.ndarray  # (H, 1), inside the reset of the new gate


@dataclass
class Network:
    langs: list[str]
    ways: list[Direction]
    out: np.ndarray  # (L, 2H)
    bias: np.ndarray  # (L, 1)


def new_network(langs: list[str], hidden: int = HIDDEN, seed: int = SEED) -> Network:
    r = np.random.default_rng(seed)
    draw = lambda *shape: (r.standard_normal(shape) * 0.3).astype(np.float32)
    ways = []
    for _ in range(2):
        inputs = draw(3 * hidden, PAD + 1)
        ways.append(Direction(inputs, draw(3 * hidden, hidden), np.zeros((hidden, 1), np.float32)))
    net = Network(langs, ways, draw(len(langs), 2 * hidden), np.zeros((len(langs), 1), np.float32))
    _hold_padding(net)
    return net


def _hold_padding(net: Network) -> None:
    """Padding keeps the state: its update gate is shut."""
    for way in net.ways:
        h = way.states.shape[1]
        way.inputs[:, PAD] = 0
        way.inputs[h : 2 * h, PAD] = 30


def _run(way: Direction, x: np.ndarray, keep: bool) -> tuple[np.ndarray, list]:
    """States after each step of x (T, B), and what the backward pass needs."""
    hidden, (steps, wide) = way.states.shape[1], x.shape
    scale = np.repeat(np.float32([0.5, 0.5, 1]), hidden)[:, None]  # sigmoid(x) = (1 + tanh(x / 2)) / 2
    inputs, states = np.ascontiguousarray((way.inputs * scale).T), way.states * scale
    h = np.zeros((hidden, wide), np.float32)
    out, kept = np.empty((steps, hidden, wide), np.float32), []
    for t in range(steps):
        a = np.ascontiguousarray(inputs[x[t]].T)
        g = states @ h
        gates = np.tanh(a[: 2 * hidden] + g[: 2 * hidden])
        gates *= 0.5
        gates += 0.5
        inner = g[2 * hidden :]
        inner += way.bias
        n = np.tanh(a[2 * hidden :] + gates[:hidden] * inner)
        if keep:
            kept.append((h, gates, inner, n))
        h = n + gates[hidden:] * (h - n)
        out[t] = h
    return out, kept


def _probabilities(net: Network, x: np.ndarray, keep: bool = False) -> tuple[np.ndarray, list]:
    """(L, T, B) of probabilities at every position of x (T, B)."""
    ahead, kept_ahead = _run(net.ways[0], x, keep)
    back, kept_back = _run(net.ways[1], x[::-1], keep)
    hidden, steps, wide = ahead.shape[1], *x.shape
    logits = np.matmul(net.out[None, :, :hidden], ahead)
    logits += np.matmul(net.out[None, :, hidden:], back)[::-1]
    logits += net.bias
    logits -= logits.max(axis=1, keepdims=True)
    np.exp(logits, out=logits)
    logits /= logits.sum(axis=1, keepdims=True)
    return logits, [ahead, back, kept_ahead, kept_back]


def _back(way: Direction, x: np.ndarray, kept: list, given: np.ndarray) -> Direction:
    """Gradients by backpropagation through time; given (T, H, B) flows into each state."""
    hidden, (steps, wide) = way.states.shape[1], x.shape
    pre = np.empty((steps, 3 * hidden, wide), np.float32)
    states, bias = np.zeros_like(way.states), np.zeros_like(way.bias)
    d = np.zeros((hidden, wide), np.float32)
    for t in range(steps - 1, -1, -1):
        h, gates, inner, n = kept[t]
        r, z = gates[:hidden], gates[hidden:]
        d = d + given[t]
        new = d * (1 - z) * (1 - n * n)
        pre[t, :hidden] = new * inner * r * (1 - r)
        pre[t, hidden : 2 * hidden] = d * (h - n) * z * (1 - z)
        pre[t, 2 * hidden :] = new
        through = pre[t].copy()
        through[2 * hidden :] *= r
        states += through @ h.T
        bias += through[2 * hidden :].sum(axis=1, keepdims=True)
        d = d * z + way.states.T @ through
    flat, index = pre.transpose(1, 0, 2).reshape(3 * hidden, -1), x.reshape(-1)
    inputs = np.stack([np.bincount(index, row, PAD + 1) for row in flat]).astype(np.float32)
    return Direction(inputs, states, bias)


def train(windows: np.ndarray, labels: np.ndarray, langs: list[str], epochs: int = EPOCHS, seed: int = SEED) -> Network:
    """windows (N, WINDOW) of bytes or PAD; labels (N,) index langs."""
    net, r = new_network(langs, seed=seed), np.random.default_rng(seed)
    hidden = net.out.shape[1] // 2
    params = [net.out, net.bias, *(p for w in net.ways for p in (w.inputs, w.states, w.bias))]
    first, second, step = [np.zeros_like(p) for p in params], [np.zeros_like(p) for p in params], 0
    total = epochs * -(-len(windows) // BATCH)
    for _ in range(epochs):
        order = r.permutation(len(windows))
        for at in range(0, len(order), BATCH):
            some = order[at : at + BATCH]
            x = np.ascontiguousarray(windows[some].T)
            p, (ahead, back, kept_ahead, kept_back) = _probabilities(net, x, keep=True)
            p[:, labels[some], np.arange(len(some))] -= 1
            p *= (x != PAD)[:, None, :] / max(1, (x != PAD).sum())
            turned = p[::-1]
            grads = [np.concatenate([np.einsum("tlb,thb->lh", p, ahead), np.einsum("tlb,thb->lh", turned, back)], axis=1), p.sum(axis=(0, 2))[:, None]]
            for way, seq, kept, part, side in ((net.ways[0], x, kept_ahead, p, net.out[:, :hidden]), (net.ways[1], x[::-1], kept_back, turned, net.out[:, hidden:])):
                g = _back(way, seq, kept, np.matmul(side.T[None], part))
                grads += [g.inputs, g.states, g.bias]
            step += 1
            rate = RATE * (1 - (step - 1) / total)
            for q, g, m, v in zip(params, grads, first, second):
                m += 0.1 * (g - m)
                v += 0.01 * (g * g - v)
                q -= rate * (m / (1 - 0.9**step)) / (np.sqrt(v / (1 - 0.99**step)) + 1e-8)
            _hold_padding(net)
    return net


def cut_windows(texts: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """(N, WINDOW) of all windows of all texts, and where each text's windows end."""
    many = np.array([-(-len(t) // WINDOW) for t in texts], np.int64)
    ends = np.cumsum(many)
    flat = np.full(int(ends[-1]) * WINDOW if len(ends) else 0, PAD, np.int16)
    for text, end, n in zip(texts, ends.tolist(), many.tolist()):
        flat[(end - n) * WINDOW : (end - n) * WINDOW + len(text)] = np.frombuffer(text, np.uint8)
    return flat.reshape(-1, WINDOW), ends


def document_probabilities(net: Network, texts: list[bytes]) -> np.ndarray:
    """(len(texts), L): mean over all positions; zeros for empty texts."""
    sums = np.zeros((len(texts), len(net.langs)))
    group, size = [], 0
    for k, text in enumerate([*texts, None]):
        if group and (text is None or size + len(text) > WIDE * WINDOW):
            parts = [texts[i] for i in group]
            windows, ends = cut_windows(parts)
            pooled = np.concatenate([np.zeros((1, len(net.langs))), np.cumsum(_pooled(net, windows), axis=0)])
            sums[group] = pooled[ends] - pooled[np.concatenate([[0], ends[:-1]])]
            group, size = [], 0
        if text is not None:
            group.append(k)
            size += len(text)
    return sums / np.maximum(1, [len(t) for t in texts])[:, None]


def _pooled(net: Network, windows: np.ndarray) -> np.ndarray:
    """(N, L) of summed probabilities of each window's positions."""
    out = np.zeros((len(windows), len(net.langs)))
    for at in range(0, len(windows), WIDE):
        x = np.ascontiguousarray(windows[at : at + WIDE].T)
        p = _probabilities(net, x)[0]
        out[at : at + WIDE] = np.einsum("tlb,tb->bl", p, (x != PAD).astype(np.float32))
    return out


def position_labels(net: Network, text: bytes) -> np.ndarray:
    """Index of the likeliest language at every byte of a text."""
    windows, _ = cut_windows([text])
    parts = [_probabilities(net, np.ascontiguousarray(windows[a : a + WIDE].T))[0].argmax(axis=1).T.reshape(-1) for a in range(0, len(windows), WIDE)]
    return np.concatenate(parts)[: len(text)] if parts else np.empty(0, np.int64)


def fit(docs: DataFrame, sample: int = SAMPLE, epochs: int = EPOCHS) -> Network | None:
    """Learn from text and lang of labelled rows outside the held-out fifth."""
    bound_batches(docs.sparkSession)
    labelled = docs.select("doc_id", "text", "lang").filter(F.col("lang").isNotNull() & F.col("doc_id").isNotNull() & F.col("text").isNotNull() & ~held_out(F.col("doc_id")))
    sizes = labelled.groupBy("lang").agg(F.count("*").alias("n")).orderBy(F.col("n").desc(), "lang").limit(LANGUAGES).collect()
    if not sizes:
        return None
    classes = max(1, min(sample, ROWS // len(sizes)))
    ranked = labelled.filter(F.col("lang").isin([r["lang"] for r in sizes])).withColumn("rank", F.xxhash64("doc_id", F.lit(SEED)))
    drawn = ranked.groupBy("lang", F.pmod(F.xxhash64("doc_id"), F.lit(classes)).alias("class")).agg(F.min("rank").alias("rank"))
    drawn = drawn.select("lang", "rank").distinct()
    at = F.lit(1) + F.pmod(F.col("rank"), F.greatest(F.length("text") - SLICE, F.lit(1))).cast("int")
    parts = ranked.join(F.broadcast(drawn), ["lang", "rank"]).select("lang", "doc_id", F.substring("text", at, F.lit(SLICE)).alias("part"))
    rows = parts.groupBy("lang", "doc_id").agg(F.min("part").alias("part")).collect()  # a row for each language and hash class, also where a doc_id repeats
    rows.sort(key=lambda r: (r["lang"], r["doc_id"], r["part"]))
    langs = sorted({r["lang"] for r in rows})
    if not langs:
        return None
    windows, ends = cut_windows([r["part"].encode() for r in rows])
    labels = np.repeat([langs.index(r["lang"]) for r in rows], np.diff(np.concatenate([[0], ends])))
    return train(windows, labels, langs, epochs)


def _predict_batches(net: Network | None):
    def f(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches):
            texts, plain = as_bytes(batch.column(2)), batch.column(2).to_pylist()
            letters = np.array([bool(t) and any(c.isalpha() for c in t) for t in plain], bool)
            if net is None:
                letters[:] = False
            p = document_probabilities(net, texts) if net else np.zeros((len(texts), 1))
            best = p.argmax(axis=1)
            langs = [net.langs[k] if ok else "und" for k, ok in zip(best.tolist(), letters.tolist())]
            score = np.where(letters, np.clip(p[np.arange(len(p)), best], 0, 1), 0.0)
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(langs, pa.string()), pa.array(score, pa.float64())], ["doc_id", "held_out", "lang_pred", "score"])

    return f


def predict(docs: DataFrame, net: Network | None) -> DataFrame:
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), held_out(F.col("doc_id")).alias("held_out"), "text").mapInArrow(
        _predict_batches(net), "doc_id long, held_out boolean, lang_pred string, score double")


def label_spans(docs: DataFrame, net: Network) -> DataFrame:
    """doc_id and spans (start, end in bytes, lang) of equal position labels."""

    def f(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches):
            spans = []
            for text in as_bytes(batch.column(1)):
                labels = position_labels(net, text)
                cut = np.flatnonzero(np.concatenate([[True], labels[1:] != labels[:-1]])).tolist() if len(labels) else []
                spans.append([{"start": a, "end": b, "lang": net.langs[labels[a]]} for a, b in zip(cut, [*cut[1:], len(labels)])])
            kind = pa.list_(pa.struct([("start", pa.int64()), ("end", pa.int64()), ("lang", pa.string())]))
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(spans, kind)], ["doc_id", "spans"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(f, "doc_id long, spans array<struct<start:long,end:long,lang:string>>")


def identify(docs: DataFrame) -> DataFrame:
    """Per row: doc_id, held_out, lang_pred, score."""
    return predict(docs, fit(docs))
