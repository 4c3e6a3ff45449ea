"""Language-model scores from a hashed maximum-entropy model.

Counts: every training text's tokens are counted (word hashes, summed in each task, then by shuffle); nothing is
dropped.  The most frequent tokens (a table of at most ``HEAD`` entries, cut at a count) travel with the tasks; counts
of all other tokens meet the texts by a join.

Model: the travelling tokens, and one leaf for the rest, are the leaves of a tree of 16 branches a node: the leaves of
least weight are merged until 256 items are left, which form 16 classes of 16 slots.  The probability of a token is the
product of a softmax at every node of its path, so each travelling token has its own probability in its context.  A
softmax has the logarithm of the branch's smoothed count as its fixed part and learns hashed features of the history
(the last word; the one before, which skips the last; both together); untrained, it gives the base score.  A
token of the rest leaf has its smoothed share of the rest's counts on top, so the probabilities of all tokens, one
unseen token among them, sum to one.

Training: in each of ``ROUNDS`` rounds the tasks start from the same weights, run minibatch gradient steps over their
share of the training texts (each text in one round) and give back the change of their weights; the changes of a row of
weights are averaged over the tasks that used the row, by uses, in two levels.  So scores depend a little on how the
table is split into tasks.  Small partitions are read by one task until there is one for ``TASK_TOKENS`` training
tokens, so that the changes stay small beside the texts however finely the table is split.  The tables of weights grow
with the number of distinct training tokens up to ``CLASS_BITS_MOST`` and ``SLOT_BITS_MOST``.

Edge cases: a null text is empty, and the empty text is its end token alone; repeated rows are scored each; null ids
count as training rows that are not held out; very long texts are read in slices of a batch, each whole; other columns,
whatever their names, are ignored; an empty table gives an empty result.
"""

from __future__ import annotations

import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import remainder, staged
from .textkernel import Kernel, buffer_of, mix, per_text, slices

HEAD, CLASSES, SLOTS = 1 << 18, 16, 16
CLASS_BITS, SLOT_BITS = 13, 14
CLASS_BITS_MOST, SLOT_BITS_MOST = 17, 18
#: Logarithm of the weight of a branch that leads to no token.
NONE = -40.0
#: Least log10 of a softmax's probability.
FLOOR = -37.0
ROUNDS, BATCH, RATE = 2, 16384, 0.3
TASK_TOKENS = 1 << 20
END, START = np.uint64(0x5EED5EED5EED5EED), np.uint64(0x0BEEF0BEEF0BEEF0)
CHUNK = 1 << 12
FLUSH = 1 << 20
FAN = 256
#: Lines of a table that one step works on: they stay in a core's cache.
LINES = 4096
#: Sums of exponentials between these are exact enough without moving the line by its largest value.
LEAST_SUM, MOST_SUM = 1e-30, 1e30
#: The head is searched by the first bits of a hash where so many tokens share them at most.
CROWD = 16
_kernel: list[Kernel] = []


def tokens(batch: pa.RecordBatch) -> tuple[np.ndarray, np.ndarray]:
    """Token hashes of the batch's texts, each followed by the end token, and the bounds of each text's."""
    if not _kernel:
        _kernel.append(Kernel())
    buf, at = buffer_of(batch.column("text"))
    words, starts, _ = _kernel[0].words(buf, at)
    bounds = per_text(starts, at)
    n = np.diff(bounds)
    ends = bounds[1:] + np.arange(len(n))
    out = np.empty(len(words) + len(n), np.uint64)
    is_word = np.ones(len(out), bool)
    is_word[ends] = False
    out[is_word], out[ends] = words, END
    return out, np.concatenate([[0], ends + 1])


def summed(keys: np.ndarray, counts: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    distinct, which = np.unique(keys, return_inverse=True)
    return distinct, np.bincount(which, counts, len(distinct)).astype(np.int64)


def count_batches(batches):
    keys, counts = np.zeros(0, np.uint64), np.zeros(0, np.int64)
    for batch in batches:
        for part in slices(batch):
            found, n = np.unique(tokens(part)[0], return_counts=True)
            keys, counts = summed(np.concatenate([keys, found]), np.concatenate([counts, n]))
            if len(keys) > FLUSH:
                yield pa.RecordBatch.from_arrays([pa.array(keys.view(np.int64)), pa.array(counts)], ["h", "c"])
                keys, counts = keys[:0], counts[:0]
    yield pa.RecordBatch.from_arrays([pa.array(keys.view(np.int64)), pa.array(counts)], ["h", "c"])


def table_bits(distinct: int) -> tuple[int, int]:
    """Bits of the two tables: four rows a distinct token (one for each feature of the history) and eight."""
    size = max(1, distinct).bit_length()
    return min(max(CLASS_BITS, size + 2), CLASS_BITS_MOST), min(max(SLOT_BITS, size + 3), SLOT_BITS_MOST)


def lines(x: np.ndarray) -> np.ndarray:
    """The rows of a table as single values: numpy moves them as a whole."""
    return x.view(f"V{x.itemsize * x.shape[1]}").ravel()


def summed_lines(g: np.ndarray, r: np.ndarray, size: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Rows of a table of ``size`` that ``r`` names, how often it does, and the sum of the lines of ``g`` at each."""
    n, width = np.bincount(r, minlength=size), g.shape[1]
    used = np.flatnonzero(n > 0)
    n, place = n[used], np.empty(size, np.int64)
    place[used] = np.arange(len(used))
    at = place.take(r)
    total = np.empty((len(used), width), np.float32)
    lines(total).put(at, lines(g))  # all that is needed where a row is named once
    often = np.flatnonzero(n > 1)
    if len(often):
        place = np.full(len(used), -1)
        place[often] = np.arange(len(often))
        group = place.take(at)
        more = np.flatnonzero(group >= 0)
        cells = group[more][:, None] * width + np.arange(width)
        total[often] = np.bincount(cells.ravel(), g.take(more, axis=0).ravel(), len(often) * width).reshape(-1, width)
    return used, n, total


class Model:
    def __init__(self, head: np.ndarray, counts: np.ndarray, rest: int = 1, bits: tuple[int, int] = (CLASS_BITS, SLOT_BITS)):
        order = np.argsort(head)
        self.head, self.counts, self.bits = head[order], counts[order], bits
        self.grow(np.concatenate([self.counts + 1, [rest]]).astype(np.int64))
        self.by_class = np.zeros((1 << bits[0], CLASSES), np.float32)
        self.by_slot = np.zeros((1 << bits[1], SLOTS), np.float32)

    def grow(self, weights: np.ndarray) -> None:
        """The tree over the head's tokens and the rest (the last leaf).  Nodes 0 to 15 are the classes."""
        n, slots = len(weights), CLASSES * SLOTS
        inner = max(0, -(-(n - slots) // (SLOTS - 1)))
        first = n - slots - (inner - 1) * (SLOTS - 1) + 1
        by_weight = np.argsort(weights, kind="stable")
        order, leaf, made = by_weight.tolist(), weights[by_weight].tolist(), []
        parent, branch = [-1] * (n + inner), [0] * (n + inner)
        below = np.full((CLASSES + inner, SLOTS), NONE)
        i = j = 0
        for node in range(inner):
            total = 0
            for b in range(SLOTS if node else first):
                if j >= len(made) or (i < n and leaf[i] <= made[j]):
                    item, weight, i = order[i], leaf[i], i + 1
                else:
                    item, weight, j = n + j, made[j], j + 1
                parent[item], branch[item] = node, b
                below[CLASSES + node, b] = np.log(weight)
                total += weight
            made.append(total)
        left = sorted([(-w, x) for w, x in zip(leaf[i:], order[i:], strict=True)] + [(-w, n + j + k) for k, w in enumerate(made[j:])])
        slot, mass = np.zeros(n + inner, np.int64), np.zeros(slots)
        for s, (w, item) in enumerate(left):
            slot[item], mass[s] = s, -w
        with np.errstate(divide="ignore"):
            below[:CLASSES] = np.maximum(np.log(mass.reshape(CLASSES, SLOTS)), NONE)
            self.at_top = np.maximum(np.log(mass.reshape(CLASSES, SLOTS).sum(axis=1)), NONE).astype(np.float32)
        self.below, self.parent, self.branch = below.astype(np.float32), np.array(parent, np.int32), np.array(branch, np.int8)
        item = np.arange(n)
        while (deep := self.parent[item] >= 0).any():
            item = np.where(deep, n + self.parent[item], item)
        self.slot = slot[item].astype(np.int32)

    def starts(self) -> np.ndarray | None:
        """Where the head's tokens with given first bits begin; None if too many share them.  Made in the task, not sent."""
        if "first" not in self.__dict__:
            shift = np.uint64(64 - max(1, (4 * len(self.head)).bit_length()))
            n = np.bincount((self.head >> shift).astype(np.int64), minlength=1 << (64 - int(shift)))
            self.shift, self.first = shift, None if n.max() > CROWD else (np.cumsum(n) - n).astype(np.int32)
        return self.first

    def find(self, h: np.ndarray) -> np.ndarray:
        """Place in the head of the first token that isn't below each of ``h``."""
        if self.starts() is None:
            return np.searchsorted(self.head, h)
        at, last = self.first.take((h >> self.shift).view(np.int64)), len(self.head) - 1
        below = np.flatnonzero((self.head.take(at, mode="clip") < h) & (at <= last))
        while len(below):
            at[below] += 1
            on = at[below]
            below = below[(self.head.take(on, mode="clip") < h[below]) & (on <= last)]
        return at

    def leaves(self, h: np.ndarray) -> np.ndarray:
        if not len(self.head):
            return np.zeros(len(h), np.int64)
        at = self.find(h)
        return np.where(self.head.take(at, mode="clip") == h, at, len(self.head))

    def steps(self, slot: np.ndarray, leaf: np.ndarray | None) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Below the classes: which token stands at which node and takes which branch there."""
        found = [(np.arange(len(slot)), slot // SLOTS, slot % SLOTS)]
        if leaf is not None:
            at, item = np.arange(len(leaf)), leaf
            while (deep := self.parent[item] >= 0).any():
                at, item = at[deep], item[deep]
                found.append((at, CLASSES + self.parent[item], self.branch[item]))
                item = len(self.slot) + self.parent[item]
        return tuple(np.concatenate([f[k] for f in found]) for k in range(3))

    def features(self, h: np.ndarray, bounds: np.ndarray) -> list[np.ndarray]:
        """Hashes of the history's features for every token."""
        place = np.arange(len(h)) - np.repeat(bounds[:-1], np.diff(bounds))
        back = []
        for k in (1, 2):
            past = np.full(len(h), START, np.uint64)
            past[k:] = np.where(place[k:] >= k, h[:-k], START)
            back.append(past)
        one, two = back
        return [mix(one + np.uint64(1)), mix(two + np.uint64(2)), mix(one * np.uint64(3) + mix(two))]

    def rows(self, features: list[np.ndarray], node: np.ndarray | None = None) -> list[np.ndarray]:
        """Rows of the features in the table of classes, or in that of the nodes below them."""
        if node is None:
            return [(f >> np.uint64(64 - self.bits[0])).view(np.int64) for f in features]
        salt = node.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)
        return [(mix(f + salt) >> np.uint64(64 - self.bits[1])).view(np.int64) for f in features]

    @staticmethod
    def powers(table: np.ndarray, rows: list[np.ndarray], fixed: np.ndarray, goal: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Exponentials of ``fixed`` and the rows of weights, their sum over each line, and the goal's exponent.  A line is
        moved by its largest value only if a sum leaves the range: to find the largest takes longer than all the rest."""
        for moved in (False, True):
            x = table.take(rows[0], axis=0)
            x += fixed
            for r in rows[1:]:
                x += table.take(r, axis=0)
            if moved:
                x -= x.max(axis=1, keepdims=True)
            own = x.ravel().take(np.arange(0, x.size, SLOTS) + goal)
            with np.errstate(over="ignore"):
                np.exp(x, out=x)
                total = np.einsum("ij->i", x)
            if moved or (total.min() > LEAST_SUM and total.max() < MOST_SUM):
                return x, total, own

    @staticmethod
    def blocks(rows: list[np.ndarray], fixed: np.ndarray, node: np.ndarray | None, goal: np.ndarray):
        """Arguments of ``powers`` for a few lines at a time, and which lines."""
        for lo in range(0, len(goal), LINES):
            part = slice(lo, lo + LINES)
            yield part, [r[part] for r in rows], fixed if node is None else fixed.take(node[part], axis=0), goal[part]

    def softmax(self, table: np.ndarray, rows: list[np.ndarray], fixed: np.ndarray, node: np.ndarray | None, goal: np.ndarray) -> np.ndarray:
        """Probabilities less the goal's 1: the slopes of the loss."""
        out = np.empty((len(goal), SLOTS), np.float32)
        for part, r, f, to in self.blocks(rows, fixed, node, goal):
            x, total, _ = self.powers(table, r, f, to)
            np.divide(x, total[:, None], out=out[part])
        out.ravel()[np.arange(0, out.size, SLOTS) + goal] -= 1
        return out

    def log_softmax(self, table: np.ndarray, rows: list[np.ndarray], fixed: np.ndarray, node: np.ndarray | None, goal: np.ndarray) -> np.ndarray:
        """log10 of the goals' probabilities."""
        out = np.empty(len(goal))
        for part, r, f, to in self.blocks(rows, fixed, node, goal):
            _, total, own = self.powers(table, r, f, to)
            out[part] = own - np.log(total.astype(float))
        out /= np.log(10)
        return np.maximum(out, FLOOR, out=out)

    def log_prob(self, h: np.ndarray, bounds: np.ndarray, slot: np.ndarray, leaf: np.ndarray | None = None) -> np.ndarray:
        """log10 of each token's slot probability, or of its leaf's."""
        features, out = self.features(h, bounds), np.empty(len(h))
        for lo in range(0, len(h), BATCH):
            s, own = slot[lo : lo + BATCH], [f[lo : lo + BATCH] for f in features]
            at, node, branch = self.steps(s, None if leaf is None else leaf[lo : lo + BATCH])
            top = self.log_softmax(self.by_class, self.rows(own), self.at_top, None, s // SLOTS)
            low = self.log_softmax(self.by_slot, self.rows([f[at] for f in own], node), self.below, node, branch)
            out[lo : lo + BATCH] = top + np.bincount(at, low, len(s))
        return out

    def learn(self, h: np.ndarray, bounds: np.ndarray, squares: list[np.ndarray], uses: list[np.ndarray] | None = None) -> None:
        leaf, features = self.leaves(h), self.features(h, bounds)
        slot = self.slot[leaf]
        for lo in range(0, len(h), BATCH):
            s, own = slot[lo : lo + BATCH], [f[lo : lo + BATCH] for f in features]
            at, node, branch = self.steps(s, leaf[lo : lo + BATCH])
            self.descend(self.by_class, self.rows(own), self.at_top, None, s // SLOTS, squares[0], uses and uses[0])
            self.descend(self.by_slot, self.rows([f[at] for f in own], node), self.below, node, branch, squares[1], uses and uses[1])

    def descend(self, table: np.ndarray, rows: list[np.ndarray], fixed: np.ndarray, node: np.ndarray | None, goal: np.ndarray, square: np.ndarray, uses) -> None:
        """One gradient step; only rows in use are touched."""
        g = self.softmax(table, rows, fixed, node, goal)
        for r in rows:
            used, n, total = summed_lines(g, r, len(table))
            for lo in range(0, len(used), LINES):
                at, step = used[lo : lo + LINES], total[lo : lo + LINES]
                sums = square.take(at, axis=0)
                sums += step * step
                lines(square).put(at, lines(sums))
                np.sqrt(sums, out=sums)
                step /= sums
                step *= RATE
                new = table.take(at, axis=0)
                new -= step
                lines(table).put(at, lines(new))
            if uses is not None:
                uses[used] += n


def packed(uses: np.ndarray, change: np.ndarray) -> bytes:
    return zlib.compress(uses.astype(np.float32).tobytes() + change.astype(np.float16).tobytes(), 1)


def unpacked(raw: bytes) -> tuple[np.ndarray, np.ndarray]:
    raw, rows = zlib.decompress(raw), CHUNK // SLOTS
    return np.frombuffer(raw, np.float32, rows), np.frombuffer(raw, np.float16, offset=4 * rows).reshape(rows, SLOTS).astype(np.float32)


def learn_batches(model: Model):
    """Gradient steps over the task's texts; gives the change of the rows of weights in use, with their uses, in chunks."""

    def run(batches):
        import copy

        own = copy.copy(model)
        own.by_class, own.by_slot = model.by_class.copy(), model.by_slot.copy()
        squares = [np.ones_like(own.by_class), np.ones_like(own.by_slot)]
        uses = [np.zeros(len(own.by_class), np.float32), np.zeros(len(own.by_slot), np.float32)]
        for batch in batches:
            for part in slices(batch):
                h, bounds = tokens(part)
                own.learn(h, bounds, squares, uses)
        step, first = CHUNK // SLOTS, 0
        for new, old, n in zip((own.by_class, own.by_slot), (model.by_class, model.by_slot), uses, strict=True):
            for lo in range(0, len(n), step * FAN):
                at = [i for i in range(lo, min(len(n), lo + step * FAN), step) if n[i : i + step].any()]
                parts = [packed(n[i : i + step], new[i : i + step] - old[i : i + step]) for i in at]
                if parts:
                    yield pa.RecordBatch.from_arrays([pa.array([(first + i) // step for i in at], pa.int32()), pa.array(parts, pa.binary())], ["chunk", "change"])
            first += len(n)

    return run


def average(key, rows):
    n, total = np.zeros(CHUNK // SLOTS, np.float32), np.zeros((CHUNK // SLOTS, SLOTS), np.float32)
    for x in rows["change"]:
        uses, change = unpacked(x.as_py())
        n += uses
        total += uses[:, None] * change
    return pa.table({"chunk": pa.array([rows["chunk"][0].as_py()], pa.int32()), "change": pa.array([packed(n, total / np.maximum(n, 1)[:, None])], pa.binary())})


def train(model: Model, texts: DataFrame, tasks: int, rounds: int = ROUNDS) -> None:
    """Learns from ``texts`` in at most so many tasks."""
    kind, step = "chunk int, change binary", CHUNK // SLOTS
    for turn in range(rounds):
        share = texts.where(F.pmod(F.xxhash64("text"), F.lit(rounds)) == turn).select("text").coalesce(tasks)
        changes = share.mapInArrow(learn_batches(model), kind).withColumn("task", F.floor(F.spark_partition_id() / FAN))
        merged = changes.groupBy("chunk", "task").applyInArrow(average, kind).groupBy("chunk").applyInArrow(average, kind)
        found = merged.toArrow()
        for chunk, change in zip(found["chunk"].to_pylist(), found["change"].to_pylist(), strict=True):
            at, table = chunk * step, model.by_class
            if at >= len(table):
                at, table = at - len(table), model.by_slot
            table[at : at + step] += unpacked(change)[1]


def score_batches(model: Model):
    """For each text what the travelling table can tell, and its other tokens with their numbers."""
    log_c = np.log10(model.counts + 1.0)

    def run(batches):
        for batch in batches:
            for part in slices(batch):
                h, bounds = tokens(part)
                leaf = model.leaves(h)
                known = leaf < len(model.head)
                value = np.where(known, log_c[np.minimum(leaf, len(log_c) - 1)] if len(log_c) else 0, 0.0)
                sums = lambda x: np.add.reduceat(x, bounds[:-1])  # noqa: E731 - each text has its end token at least
                owner = np.repeat(np.arange(len(bounds) - 1), np.diff(bounds))[~known]
                order = np.lexsort((h[~known], owner))
                t, o = h[~known][order], owner[order]
                new = np.ones(len(t), bool)
                new[1:] = (t[1:] != t[:-1]) | (o[1:] != o[:-1])
                first = np.flatnonzero(new)
                tail_at = pa.array(np.searchsorted(o[first], np.arange(len(bounds))).astype(np.int32))
                columns = {
                    "n_tokens": np.diff(bounds), "n_head": sums(known.astype(np.int64)), "head_sum": sums(value),
                    "leaf_sum": sums(model.log_prob(h, bounds, model.slot[leaf], leaf)),
                }
                made = {c: part.column(c) for c in ("doc_id", "k")} | {c: pa.array(x) for c, x in columns.items()}
                made["tail"] = pa.ListArray.from_arrays(tail_at, pa.array(t[first].view(np.int64)))
                made["tail_n"] = pa.ListArray.from_arrays(tail_at, pa.array(np.diff(np.concatenate([first, [len(t)]])).astype(np.int32)))
                yield pa.RecordBatch.from_pydict(made)

    return run


def head_table(counts: DataFrame, most: int = HEAD) -> tuple[np.ndarray, np.ndarray]:
    """The tokens above a count that at most ``most`` tokens reach; the count is found from a small histogram."""
    level = F.floor(F.log2("c") * 16).cast("int")
    seen, cut = 0, None
    for row in counts.groupBy(level.alias("level")).agg(F.count("*").alias("n"), F.min("c").alias("least")).orderBy(F.desc("level")).collect():
        seen += row["n"]
        if seen > most:
            break
        cut = row["least"]
    if cut is None:
        return np.zeros(0, np.uint64), np.zeros(0, np.int64)
    rows = counts.where(F.col("c") >= cut).select("h", "c").toArrow()
    return np.asarray(rows["h"]).view(np.uint64), np.asarray(rows["c"])


def lm_scores(docs: DataFrame, is_training) -> DataFrame:
    """doc_id, n_tokens, n_known, train_tokens, base_score and score of every row; learns where ``is_training`` holds."""
    texts = docs.select("doc_id", F.col("text"), F.xxhash64("doc_id", "text").alias("k"))
    seen = texts.where(is_training)
    counts = staged(seen.select("text").mapInArrow(count_batches, "h long, c long").groupBy("h").agg(F.sum("c").alias("c")), "counts")
    total = counts.agg(F.coalesce(F.sum("c"), F.lit(0)).alias("n"), F.count("*").alias("v")).first()
    head, most = head_table(counts)
    rest = total["n"] - int(most.sum()) + total["v"] - len(head) + 1
    model = Model(head, most, rest, table_bits(total["v"]))
    train(model, seen, max(1, -(-total["n"] // TASK_TOKENS)))
    id_type = docs.schema["doc_id"].dataType.simpleString()
    scored = staged(texts.mapInArrow(score_batches(model), f"doc_id {id_type}, k long, n_tokens long, n_head long, head_sum double, leaf_sum double, tail array<long>, tail_n array<int>"), "scored")
    tail = scored.select("k", F.explode(F.arrays_zip("tail", "tail_n")).alias("t")).select("k", F.col("t.tail").alias("h"), F.col("t.tail_n").alias("n"))
    # Rows that are repeated share k; their tokens are counted once.
    met = tail.join(counts, "h", "left").groupBy("k", "h").agg(F.max("n").alias("n"), F.max("c").alias("c"))
    rare = met.groupBy("k").agg(F.sum(F.when(F.col("c") > 0, F.col("n") * F.log10(F.col("c") + 1))).alias("tail_sum"), F.sum(F.when(F.col("c") > 0, F.col("n"))).alias("n_tail"))
    rare_sum = F.coalesce("tail_sum", F.lit(0.0))
    return scored.drop("tail", "tail_n").join(rare, "k", "left").select(
        "doc_id", "n_tokens", (F.col("n_head") + F.coalesce("n_tail", F.lit(0))).alias("n_known"), F.lit(total["n"]).cast("long").alias("train_tokens"),
        (F.col("head_sum") + rare_sum - F.col("n_tokens") * F.log10(F.lit(float(total["n"] + total["v"] + 1)))).alias("base_score"),
        (F.col("leaf_sum") + rare_sum - (F.col("n_tokens") - F.col("n_head")) * F.log10(F.lit(float(rest)))).alias("score"),
    )


def op8_lm_scoring(docs: DataFrame) -> DataFrame:
    held_out = F.coalesce(remainder(F.col("doc_id"), 7) == 2, F.lit(False))
    scored = lm_scores(docs.select("doc_id", "text"), ~held_out)
    return scored.select("doc_id", held_out.alias("held_out"), "n_tokens", "n_known", "train_tokens", "base_score", "score")
