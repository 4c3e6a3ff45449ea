"""Toxicity of whole texts: a bidirectional gated recurrent network with attention pooling, trained in numpy.

A word's input is the sum of a hashed word vector, of hashed vectors of its character n-grams (those at its start apart
from the others), and of what a character layer makes of it: a convolution over the vectors of its bytes, pooled by
maximum.  Texts are read in windows of words that overlap by half; in each, a forward and a backward gated recurrent
layer run, attention pools their states, and one logit comes out.  A text's score is that of its most toxic window.
Every window of every text is scored.

Training sees at most ``SAMPLE`` toxic and ``SAMPLE_CLEAN`` other labelled texts, all windows of a toxic and
``CLEAN_WINDOWS`` of another; texts of more than ``SAMPLE_BYTES`` are no part of the sample.  That is the documented bound of the sample.  It runs in one task, so
the driver holds the trained rows only and a lost executor repeats it with the same result.  Labels are of texts, so
after the first pass only those windows of a toxic text count as toxic that the network itself finds so.  Last, the bias
is moved so that the threshold lies where it tells the classes apart best, mostly by a fifth of the texts that is kept
back from training for that.

Edge cases: null, empty and wordless texts score 0; a table without labels of both classes gives score 0 everywhere;
repeated rows and null ids are kept (a null id counts as not held out); ids may be of any type; very long texts are
scored in all their windows, and a very long word byte by byte; the score's column replaces one of the same name.
"""

from __future__ import annotations

import pickle

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType, StructField, StructType

from .common import remainder
from .textkernel import ODD, Kernel, buffer_of, mix, per_text, slices

WINDOW, STRIDE = 32, 16
DIM, HIDDEN = 8, 8
WORD_BITS, CHAR_BITS = 18, 18
GRAMS = (3, 4, 5)
SAMPLE, SAMPLE_CLEAN, SAMPLE_BYTES = 2000, 4000, 1 << 16
#: Windows of a clean text that are learned from (all of a toxic one are), and how far apart windows lie in training.
CLEAN_WINDOWS, TRAIN_STRIDE = 32, 24
#: A word or n-gram seen in fewer texts of the sample (or a smaller share of them) gets no vector: it could only be learned by heart.
LEAST_TEXTS, LEAST_SHARE = 4, 0.004
#: The character layer: size of a byte's vector, bytes that a filter sees.
BYTE_DIM, REACH = 6, 3
#: It learns in smaller steps than the other layers and its filters shrink in each, or it would learn words by heart.
CHAR_RATE, CHAR_DECAY = 0.001, 0.01
THRESHOLD = 0.3
SEPARATORS = (*range(48), *range(58, 65), *range(91, 97), *range(123, 128))
_kernel: list[Kernel] = []


def kernel() -> Kernel:
    if not _kernel:
        _kernel.append(Kernel(SEPARATORS))
    return _kernel[0]


def word_features(buf: np.ndarray, hashes: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Rows of the vector table for each word, one after the other, with the bounds of each word's; and the same of bytes."""
    size = ends - starts
    at = np.cumsum(size) - size
    place = np.arange(int(size.sum())) - np.repeat(at, size)
    chars = kernel().lower[buf[np.repeat(starts, size) + place]]
    value = kernel().values[chars]
    room = np.repeat(size, size) - place
    owner = np.repeat(np.arange(len(size), dtype=np.int32), size)
    owners, rows = [np.arange(len(size), dtype=np.int32)], [(hashes >> np.uint64(64 - WORD_BITS)).astype(np.int32)]
    for n in GRAMS:
        fits = np.flatnonzero(room >= n)
        total = np.full(len(fits), n, np.uint64)
        for k in range(n):
            total += value[fits + k] * np.uint64(pow(ODD, k + 1, 1 << 64))
        total = mix(total + (place[fits] == 0).astype(np.uint64) * np.uint64(0x9E37))
        owners.append(owner[fits])
        rows.append((total >> np.uint64(64 - CHAR_BITS)).astype(np.int32) + np.int32(1 << WORD_BITS))
    owners, rows = np.concatenate(owners), np.concatenate(rows)
    order = np.argsort(owners, kind="stable")
    return rows[order], np.searchsorted(owners[order], np.arange(len(size) + 1)), chars, np.append(at, len(chars))


def window_starts(n_words: np.ndarray, stride: int = STRIDE) -> tuple[np.ndarray, np.ndarray]:
    """Text and first word (within it) of every window; together the windows cover every word."""
    count = np.where(n_words > WINDOW, -(-(n_words - WINDOW) // stride) + 1, (n_words > 0).astype(np.int64))
    text = np.repeat(np.arange(len(n_words)), count)
    k = np.arange(int(count.sum())) - np.repeat(np.cumsum(count) - count, count)
    return text, np.minimum(k * stride, np.maximum(n_words[text] - WINDOW, 0))


def sigmoid(x: np.ndarray) -> np.ndarray:
    return 0.5 * np.tanh(0.5 * x) + 0.5


class Network:
    """Parameters: vectors (table), and for both directions input weights, recurrent weights, biases; attention; output."""

    def __init__(self, seed: int = 7):
        r = np.random.default_rng(seed)
        self.vectors = np.zeros(((1 << WORD_BITS) + (1 << CHAR_BITS), DIM), np.float32)
        self.p = {}
        for d in "fb":
            self.p["W" + d] = r.normal(0, 0.4, (DIM, 3 * HIDDEN)).astype(np.float32)
            self.p["U" + d] = r.normal(0, 0.2, (HIDDEN, 3 * HIDDEN)).astype(np.float32)
            self.p["b" + d] = np.zeros(3 * HIDDEN, np.float32)
        self.p["v"] = r.normal(0, 0.3, 2 * HIDDEN).astype(np.float32)
        self.p["o"] = r.normal(0, 0.3, 2 * HIDDEN).astype(np.float32)
        self.p["c"] = np.zeros(1, np.float32)
        self.p["bytes"] = r.normal(0, 0.3, (256, BYTE_DIM)).astype(np.float32)
        self.p["filter"] = r.normal(0, 0.01, (REACH * BYTE_DIM, DIM)).astype(np.float32)

    def spelled(self, chars: np.ndarray, at: np.ndarray) -> tuple[np.ndarray, tuple]:
        """The character layer: for each word the maximum of every filter over its bytes; ``at``: the words' bounds.
        A filter reads a byte and those before it, with byte 0 in front of the word."""
        owner_start = np.repeat(at[:-1], np.diff(at))
        seen = np.zeros((REACH, len(chars)), np.uint8)
        for k in range(REACH):
            place = np.arange(len(chars)) - k
            fits = place >= owner_start
            seen[k, fits] = chars[place[fits]]
        out = np.zeros((len(at) - 1, DIM), np.float32)
        first = np.zeros((len(at) - 1, DIM), np.int64)
        for lo in range(0, len(at) - 1, 1 << 12):
            hi = min(lo + (1 << 12), len(at) - 1)
            a, b = at[lo], at[hi]
            value = sum(self.p["bytes"][seen[k, a:b]] @ self.p["filter"][k * BYTE_DIM : (k + 1) * BYTE_DIM] for k in range(REACH))
            best = np.maximum.reduceat(value, at[lo:hi] - a, axis=0)
            out[lo:hi] = np.tanh(best)
            is_best = np.where(value == np.repeat(best, np.diff(at[lo : hi + 1]), axis=0), np.arange(a, b)[:, None], len(chars))
            first[lo:hi] = np.minimum.reduceat(is_best, at[lo:hi] - a, axis=0)
        return out, (seen, first)

    def spelled_gradients(self, out: np.ndarray, trace: tuple, d_out: np.ndarray) -> dict:
        """Gradients of the character layer: each maximum passes its slope to the bytes it was taken at."""
        seen, first = trace
        d = d_out * (1 - out * out)
        g = {"bytes": np.zeros_like(self.p["bytes"]), "filter": np.zeros_like(self.p["filter"])}
        for k in range(REACH):
            part = slice(k * BYTE_DIM, (k + 1) * BYTE_DIM)
            for j in range(DIM):
                hit = seen[k, first[:, j]]
                g["filter"][part, j] = d[:, j] @ self.p["bytes"][hit]
                g["bytes"] += np.bincount(hit, d[:, j], 256)[:, None] * self.p["filter"][part, j]
        return g

    def packed(self) -> bytes:
        used = np.flatnonzero(self.vectors.any(axis=1)).astype(np.int32)
        return pickle.dumps((self.p, used, self.vectors[used]))

    @classmethod
    def unpacked(cls, raw: bytes) -> Network:
        net = cls()
        net.p, used, rows = pickle.loads(raw)
        net.vectors[used] = rows
        return net

    def words(self, rows: np.ndarray, bounds: np.ndarray) -> np.ndarray:
        """Input vector of each word: the sum of its rows."""
        run = np.zeros((len(bounds) - 1, DIM), np.float32)
        for lo in range(0, len(bounds) - 1, 1 << 14):  # every word has a row, so reduceat's segments are never empty
            hi = min(lo + (1 << 14), len(bounds) - 1)
            run[lo:hi] = np.add.reduceat(self.vectors[rows[bounds[lo] : bounds[hi]]], bounds[lo:hi] - bounds[lo], axis=0)
        return run

    def run_direction(self, d: str, gates_in: np.ndarray, index: np.ndarray, mask: np.ndarray, trace: list | None = None) -> np.ndarray:
        """States (steps, HIDDEN, windows) of one direction; gates_in: word's input to the gates, (words, 3 HIDDEN)."""
        steps, n = index.shape[1], index.shape[0]
        u = self.p["U" + d].T.copy()
        h = np.zeros((HIDDEN, n), np.float32)
        out = np.empty((steps, HIDDEN, n), np.float32)
        for t in range(steps) if d == "f" else range(steps - 1, -1, -1):
            x = gates_in[index[:, t]].T
            g = u @ h
            zr = sigmoid(x[: 2 * HIDDEN] + g[: 2 * HIDDEN])
            z, r = zr[:HIDDEN], zr[HIDDEN:]
            cand = np.tanh(x[2 * HIDDEN :] + r * g[2 * HIDDEN :])
            new = cand + z * (h - cand)
            if mask is not None:
                new = np.where(mask[:, t], new, h)
            if trace is not None:
                trace.append((t, h, z, r, cand, g[2 * HIDDEN :]))
            h = out[t] = new
        return out

    def forward(self, inputs: np.ndarray, index: np.ndarray, mask: np.ndarray | None, keep: bool = False):
        """Logits of windows; index (windows, steps) into the words' ``inputs``."""
        traces = {"f": [] if keep else None, "b": [] if keep else None}
        states = np.concatenate([self.run_direction(d, inputs @ self.p["W" + d] + self.p["b" + d], index, mask, traces[d]) for d in "fb"], axis=1)
        energy = np.einsum("k,tkn->tn", self.p["v"], states)
        if mask is not None:
            energy = np.where(mask.T, energy, -1e9)
        weight = np.exp(energy - energy.max(axis=0))
        weight /= weight.sum(axis=0)
        pooled = np.einsum("tn,tkn->kn", weight, states)
        logit = self.p["o"] @ pooled + self.p["c"][0]
        return (logit, states, weight, pooled, traces) if keep else logit

    def gradients(self, inputs: np.ndarray, index: np.ndarray, mask: np.ndarray, target: np.ndarray, weight_of: np.ndarray):
        """Gradients of the weighted logistic loss, for the parameters and for the words' inputs."""
        logit, states, weight, pooled, traces = self.forward(inputs, index, mask, keep=True)
        d_logit = ((sigmoid(logit) - target) * weight_of / len(target)).astype(np.float32)
        g = {"o": pooled @ d_logit, "c": np.array([d_logit.sum()], np.float32)}
        d_pooled = self.p["o"][:, None] * d_logit
        d_weight = np.einsum("kn,tkn->tn", d_pooled, states)
        d_energy = weight * (d_weight - (weight * d_weight).sum(axis=0))
        g["v"] = np.einsum("tn,tkn->k", d_energy, states)
        d_states = weight[:, None, :] * d_pooled[None] + d_energy[:, None, :] * self.p["v"][None, :, None]
        d_inputs = np.zeros_like(inputs)
        for d, part in (("f", slice(0, HIDDEN)), ("b", slice(HIDDEN, None))):
            u = self.p["U" + d]
            carry = np.zeros((HIDDEN, len(target)), np.float32)
            d_u, d_gates_at = np.zeros_like(u), np.empty((index.shape[1], len(target), 3 * HIDDEN), np.float32)
            for t, h, z, r, cand, un in reversed(traces[d]):
                up = d_states[t, part] + carry
                live = mask[:, t]
                dh = np.where(live, up, 0)
                d_cand = dh * (1 - z) * (1 - cand * cand)
                d_z = dh * (h - cand) * z * (1 - z)
                d_r = d_cand * un * r * (1 - r)
                through = np.concatenate([d_z, d_r, d_cand * r])
                d_gates_at[t] = np.concatenate([d_z, d_r, d_cand]).T
                d_u += h @ through.T
                carry = np.where(live, dh * z, up) + u @ through
            flat = d_gates_at.reshape(-1, 3 * HIDDEN)
            g["U" + d], g["b" + d] = d_u, flat.sum(axis=0)
            d_x = flat @ self.p["W" + d].T
            words = index.T.reshape(-1)
            g["W" + d] = inputs[words].T @ flat
            for k in range(DIM):
                d_inputs[:, k] += np.bincount(words, d_x[:, k], len(inputs))
        return g, d_inputs, logit


def some(chars: np.ndarray, at: np.ndarray, words: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The bytes of some of the words, and their bounds."""
    n = at[words + 1] - at[words]
    edges = np.concatenate([[0], np.cumsum(n)])
    return chars[np.repeat(at[words] - edges[:-1], n) + np.arange(int(n.sum()))], edges


def train(texts: np.ndarray, toxic: np.ndarray, index: np.ndarray, mask: np.ndarray, rows: np.ndarray, bounds: np.ndarray, chars: np.ndarray, at: np.ndarray, epochs: int = 4, batch: int = 512, least_steps: int = 320) -> Network:
    """Windows ``index`` (into words, whose table rows are given) of ``texts`` (numbered); ``toxic``: label by text."""
    net, r = Network(), np.random.default_rng(11)
    # Windows of one clean word over and over, which junk texts hold, are added as windows that aren't toxic.
    clean = np.flatnonzero(toxic[texts] == 0)
    again = r.choice(clean, len(clean) // 10)
    texts = np.concatenate([texts, texts[again]])
    index = np.concatenate([index, np.repeat(index[again, :1], index.shape[1], axis=1)])
    mask = np.concatenate([mask, np.ones((len(again), mask.shape[1]), bool)])
    label = toxic[texts].astype(np.float32)
    # Rows that too few texts hold are left out of training and stay zero.
    per_word = np.diff(bounds)
    seen = np.unique(np.repeat(texts, index.shape[1])[mask.ravel()].astype(np.int64) * len(per_word) + index[mask]) % len(per_word)
    in_texts = np.bincount(seen, minlength=len(per_word))
    support = np.bincount(rows, np.repeat(in_texts, per_word), len(net.vectors))
    usable = support >= max(LEAST_TEXTS, LEAST_SHARE * len(toxic))
    keep = usable[rows]
    keep[bounds[:-1]] = True  # one row a word at least; an unusable one stays zero as its gradient is dropped
    rows, bounds = rows[keep], np.concatenate([[0], np.cumsum(keep)])[bounds]
    squares = np.full(len(net.vectors), 1e-4, np.float32)
    m, s = ({k: np.zeros_like(x) for k, x in net.p.items()} for _ in range(2))
    step = 0
    # A fifth of the texts is only used to place the threshold.
    kept_back = mix(np.arange(len(toxic), dtype=np.uint64)) % np.uint64(5) == 0
    learned = ~kept_back[texts]
    counts = learned.copy()
    if len(label) < batch * least_steps // epochs:  # a small sample is read more often, in smaller steps
        batch = max(64, batch * epochs * len(label) // (batch * least_steps))
        epochs = max(epochs, min(20, least_steps * batch // len(label)))
    for turn in range(epochs):
        chosen = r.permutation(np.flatnonzero(counts))
        share = max(1e-3, label[chosen].mean())
        for lo in range(0, len(chosen), batch):
            pick = chosen[lo : lo + batch]
            words, local = np.unique(index[pick], return_inverse=True)
            local = local.reshape(len(pick), -1)
            flat, edges = some(rows, bounds, words)
            n = np.diff(edges)
            spelled, trace = net.spelled(*some(chars, at, words))
            inputs = net.words(flat, edges) + spelled
            g, d_inputs, _ = net.gradients(inputs, local, mask[pick], label[pick], np.where(label[pick] > 0, 0.5 / share, 0.5 / (1 - share)))
            g |= net.spelled_gradients(spelled, trace, d_inputs)
            step += 1
            for k, x in net.p.items():
                m[k] = 0.9 * m[k] + 0.1 * g[k]
                s[k] = 0.999 * s[k] + 0.001 * g[k] ** 2
                x -= (CHAR_RATE if k in ("bytes", "filter") else 0.01) * (m[k] / (1 - 0.9**step)) / (np.sqrt(s[k] / (1 - 0.999**step)) + 1e-8)
            net.p["filter"] *= 1 - CHAR_DECAY
            owner = np.repeat(np.arange(len(words)), n)
            table_rows, which = np.unique(flat, return_inverse=True)
            d_rows = np.stack([np.bincount(which, d_inputs[owner, k], len(table_rows)) for k in range(DIM)], axis=1)
            d_rows[~usable[table_rows]] = 0
            squares[table_rows] += (d_rows**2).mean(axis=1)
            net.vectors[table_rows] -= (0.05 * d_rows / np.sqrt(squares[table_rows])[:, None]).astype(np.float32)
        scores = score_windows(net, net.words(rows, bounds) + net.spelled(chars, at)[0], index, mask)
        best = np.full(len(toxic), -np.inf)
        np.maximum.at(best, texts, scores)
        # Of a toxic text: the windows that the network finds toxic, and in the first half of the passes its most toxic
        # one.  A text in which nothing was found by then is no longer learned, rather than learned by heart.
        counts = learned & ((label == 0) | (scores > 0) | ((scores >= best[texts]) & (2 * (turn + 1) < epochs)))
    net.p["c"] += np.float32(np.log(THRESHOLD / (1 - THRESHOLD)) - threshold(best, toxic, np.where(kept_back, 8.0, 1.0)))
    return net


def threshold(best: np.ndarray, toxic: np.ndarray, weight: np.ndarray) -> float:
    """The logit that tells the classes apart best, a clean text flagged counting as ten toxic ones missed (as shares
    of their classes); texts that weren't learned from weigh more.  In the middle between two texts."""
    seen = np.isfinite(best)
    best, toxic, weight = best[seen], toxic[seen], weight[seen]
    order = np.argsort(-best)
    found = np.where(toxic[order] == 1, weight[order] / max(1e-9, weight[toxic == 1].sum()), 0).cumsum()
    flagged = np.where(toxic[order] == 0, weight[order] / max(1e-9, weight[toxic == 0].sum()), 0).cumsum()
    last = int(np.argmax(found - 10 * flagged))
    at = best[order]
    return float((at[last] + at[min(last + 1, len(at) - 1)]) / 2)


def score_windows(net: Network, inputs: np.ndarray, index: np.ndarray, mask: np.ndarray, block: int = 4096) -> np.ndarray:
    out = np.empty(len(index), np.float64)
    for lo in range(0, len(index), block):
        part = mask[lo : lo + block]
        out[lo : lo + block] = net.forward(inputs, index[lo : lo + block], None if part.all() else part)
    return out


def windows_of(batch: pa.RecordBatch):
    """Distinct words' table rows with bounds and bytes with bounds, and the windows: text, index into the words, mask."""
    buf, at = buffer_of(batch.column("text"))
    hashes, starts, ends = kernel().words(buf, at)
    bounds = per_text(starts, at)
    distinct, first, which = np.unique(hashes, return_index=True, return_inverse=True)
    rows, row_bounds, chars, char_bounds = word_features(buf, distinct, starts[first], ends[first])
    text, start = window_starts(np.diff(bounds))
    place = (bounds[text] + start)[:, None] + np.arange(WINDOW)
    mask = place < bounds[text + 1][:, None]
    index = which.astype(np.int32)[np.minimum(place, max(0, len(which) - 1))] if len(which) else place.astype(np.int32)
    return (rows, row_bounds, chars, char_bounds), text, np.where(mask, index, 0), mask


def input_vectors(net: Network, words: tuple) -> np.ndarray:
    rows, row_bounds, chars, char_bounds = words
    return net.words(rows, row_bounds) + net.spelled(chars, char_bounds)[0]


def sample_batches(batches):
    """Windows of sampled texts for training: (doc, label, the window's words)."""
    for batch in batches:
        for part in slices(batch):
            buf, at = buffer_of(part.column("text"))
            _, starts, ends = kernel().words(buf, at)
            bounds = per_text(starts, at)
            text, start = window_starts(np.diff(bounds), TRAIN_STRIDE)
            # Of a clean text with many windows, those of the least hashes of their number.
            number = np.arange(len(text)) - np.searchsorted(text, text)
            by_hash = np.lexsort((mix(number.astype(np.uint64) + np.uint64(1)), text))
            rank = np.empty(len(text), np.int64)
            rank[by_hash] = number
            keep = (np.asarray(part.column("toxic"))[text] == 1) | (rank < CLEAN_WINDOWS)
            text, start = text[keep], start[keep]
            first = bounds[text] + start
            last = np.minimum(first + WINDOW, bounds[text + 1])
            words = [b" ".join(buf[s:e].tobytes() for s, e in zip(starts[a:b], ends[a:b], strict=True)).decode("utf-8", "replace") for a, b in zip(first, last, strict=True)]
            yield pa.RecordBatch.from_arrays([part.column("doc").take(pa.array(text)), part.column("toxic").take(pa.array(text)), pa.array(words, pa.string())], ["doc", "toxic", "words"])


def train_batches(batches):
    """All sampled windows meet here, in one task; gives the trained network, or nothing where a class is missing."""
    found = list(batches)
    rows = pa.Table.from_batches(found).sort_by([("doc", "ascending"), ("words", "ascending")]) if found else None
    if rows is not None and rows.num_rows:
        docs_seen, text = np.unique(rows["doc"].to_numpy().astype(str), return_inverse=True)
        toxic = np.zeros(len(docs_seen), np.int64)
        toxic[text] = np.asarray(rows["toxic"])
        if len(set(toxic.tolist())) == 2:
            # Each window is one row of words here, so its words are windows_of's single window.
            words, window, index, mask = windows_of(pa.RecordBatch.from_arrays([rows["words"].combine_chunks()], ["text"]))
            yield pa.RecordBatch.from_arrays([pa.array([train(text[window], toxic, index, mask, *words).packed()], pa.binary())], ["network"])


def fit(docs: DataFrame, labels: DataFrame, sample: int = SAMPLE, sample_clean: int = SAMPLE_CLEAN) -> bytes | None:
    """Trains on at most ``sample`` toxic and ``sample_clean`` other texts whose crc32 remainder isn't 2, those of the least id hashes."""
    known = labels.where(F.col("toxic").isin(0, 1) & F.col("doc_id").isNotNull()).where(remainder(F.col("doc_id"), 4) != 2).groupBy(F.col("doc_id").cast("string").alias("doc")).agg(F.max("toxic").cast("int").alias("toxic"))
    least = F.xxhash64("doc")
    ids = known.where("toxic = 1").orderBy(least, "doc").limit(sample).union(known.where("toxic = 0").orderBy(least, "doc").limit(sample_clean))
    short = docs.where(F.octet_length("text") <= SAMPLE_BYTES).select(F.col("doc_id").cast("string").alias("doc"), "text")
    windows = short.join(F.broadcast(ids), "doc").mapInArrow(sample_batches, "doc string, toxic int, words string")
    found = windows.repartition(1).mapInArrow(train_batches, "network binary").collect()
    return bytes(found[0]["network"]) if found else None


def score_batches(raw: bytes | None):
    def run(batches):
        net = None if raw is None else Network.unpacked(raw)
        for batch in batches:
            for part in slices(batch):
                best = np.full(part.num_rows, -np.inf)
                if net is not None:
                    words, text, index, mask = windows_of(part)
                    if len(text):
                        np.maximum.at(best, text, score_windows(net, input_vectors(net, words), index, mask))
                score = np.where(np.isfinite(best), sigmoid(np.clip(best, -60, 60)), 0.0)
                yield pa.RecordBatch.from_arrays([*(part.column(c) for c in part.schema.names[:-1]), pa.array(score)], [*part.schema.names[:-1], "score"])

    return run


def toxicity_scores(docs: DataFrame, labels: DataFrame, keep: list[str]) -> DataFrame:
    """Columns ``keep`` of ``docs`` and score; the trained rows travel with the tasks (their number is bounded by the sample)."""
    raw = fit(docs, labels)
    kept = [c for c in keep if c.lower() != "score"]
    columns = docs.select(*kept, F.col("text").alias("text"))
    # The text that is scored comes last, whatever is kept beside it, and is not returned.
    names = [f"c{i}" for i in range(len(kept))]
    scored = columns.toDF(*names, "text").mapInArrow(score_batches(raw), StructType([*(StructField(n, docs.schema[c].dataType) for n, c in zip(names, kept, strict=True)), StructField("score", DoubleType())]))
    return scored.toDF(*kept, "score")


def op3_toxicity(docs: DataFrame, labels: DataFrame) -> DataFrame:
    scored = toxicity_scores(docs, labels, ["doc_id"])
    held_out = F.coalesce(remainder(F.col("doc_id"), 4) == 2, F.lit(False))
    return scored.select("doc_id", held_out.alias("held_out"), "score", (F.col("score") >= THRESHOLD).cast("int").alias("predicted"))
