"""Near-duplicate detection with HyperMinHash sketches.

Every text's set of five-word shingles is reduced, in one pass, to ``BUCKETS`` registers: the smallest hash of a bucket
as its count of leading zeros and ten mantissa bits.  Equal sets become one node.  Bands of registers give buckets of
candidate nodes; a pair's Jaccard is first estimated from its registers, corrected for registers that agree by chance,
and every pair that the estimate can't rule out is confirmed on the full sets.

Groups are found without their pairs.  In a round, each bucket has one pivot (first its most central member, then
another) and each node is compared with one pivot of its buckets; confirmed links are closed to components and a pair
inside one component is never looked at again.  That shrinks a group of thousands to one component and its outliers.
All pairs that are left in a bucket between different components are then compared if they share one of the shingles on
which a link depends (an exact condition, whatever the order of shingles; common ones are put last); so no link between
different components is lost and no cap is set.

Every intermediate result is a table in the shared folder, deleted once a later one replaces it.  Sets and registers of
the nodes that share a bucket are stored by node, so that each round shuffles pairs and not sets.  The driver sees
counts and one table of fixed size (the order of shingles).

Edge cases: null, empty and wordless texts have size 0 and link with nothing; texts of fewer than five words are one
shingle; equal rows are one node and each row is returned; null ids take part and come after all others (a component
of null ids alone has a null component_id, and its rows are kept); very long texts are hashed in pieces; other columns
of the input, whatever their names, are ignored; an empty table gives an empty result.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .common import A_TO_Z, discard, staged, stored_by
from .textkernel import ODD, Kernel, buffer_of, mix, per_text, slices

WIDTH, BUCKETS, PER_BAND = 5, 160, 5
BANDS = BUCKETS // PER_BAND
MANTISSA = 10
EMPTY = np.uint16(0xFFFF)
PERCENT = 85
#: Rounds with one pivot a bucket before the remaining pairs are compared, and the estimate's margin in deviations.
PIVOT_ROUNDS, MARGIN = 2, 6.0
#: Cells of the hash range (powers of two) by which common shingles are told from others.
CELL_BITS = 18
_kernel: list[Kernel] = []


def shingles(batch: pa.RecordBatch, width: int = WIDTH) -> tuple[np.ndarray, np.ndarray]:
    """Sorted distinct shingle hashes, text by text, and the bounds of each text's."""
    if not _kernel:
        _kernel.append(Kernel())
    buf, at = buffer_of(batch.column("text"))
    words, starts, _ = _kernel[0].words(buf, at)
    bounds = per_text(starts, at)
    n = np.diff(bounds)
    step = [np.uint64(pow(ODD, k, 1 << 64)) for k in range(width)]
    full = np.maximum(n - width + 1, 0)
    owner = np.repeat(np.arange(len(n)), full)
    first = np.arange(int(full.sum())) - np.repeat(np.cumsum(full) - full, full) + np.repeat(bounds[:-1], full)
    value = np.zeros(len(first), np.uint64)
    for k in range(width):
        value += words[first + k] * step[k]
    value = mix(value + np.uint64(width))
    short = np.flatnonzero((n > 0) & (n < width))
    if len(short):
        whole = [mix(np.array([(words[bounds[i] : bounds[i + 1]] * np.array(step[: n[i]], np.uint64)).sum(dtype=np.uint64) + np.uint64(n[i])]))[0] for i in short]
        owner, value = np.concatenate([owner, short]), np.concatenate([value, np.array(whole, np.uint64)])
    order = np.lexsort((value, owner))
    owner, value = owner[order], value[order]
    new = np.ones(len(value), bool)
    new[1:] = (owner[1:] != owner[:-1]) | (value[1:] != value[:-1])
    owner, value = owner[new], value[new]
    return value, np.searchsorted(owner, np.arange(len(n) + 1))


def registers(value: np.ndarray, bounds: np.ndarray) -> np.ndarray:
    """(texts, BUCKETS) compressed minima."""
    least = np.full((len(bounds) - 1) * BUCKETS, np.iinfo(np.uint64).max, np.uint64)
    owner = np.repeat(np.arange(len(bounds) - 1), np.diff(bounds))
    bucket = ((value >> np.uint64(32)) * np.uint64(BUCKETS)) >> np.uint64(32)
    rest = mix(value ^ np.uint64(ODD))
    np.minimum.at(least, owner * BUCKETS + bucket.astype(np.int64), rest)
    m, e = np.frexp(least.astype(np.float64))
    packed = (np.clip(64 - e, 0, 62).astype(np.uint16) << MANTISSA) | ((m - 0.5) * 2 * (1 << MANTISSA)).astype(np.uint16)
    packed[least == np.iinfo(np.uint64).max] = EMPTY
    return packed.reshape(-1, BUCKETS)


def digests(value: np.ndarray, bounds: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """128 bits of each set, the same for any order of its members."""
    sums = []
    for salt in (0x51ED270B, 0x2545F491):
        run = np.concatenate([np.zeros(1, np.uint64), np.cumsum(mix(value + np.uint64(salt)), dtype=np.uint64)])
        sums.append((run[bounds[1:]] - run[bounds[:-1]]).view(np.int64))
    return sums[0], sums[1]


def sketch_batches(batches):
    for batch in batches:
        for part in slices(batch):
            value, bounds = shingles(part)
            hi, lo = digests(value, bounds)
            sketch = [x.tobytes() for x in registers(value, bounds)]
            yield pa.RecordBatch.from_arrays([part.column("doc_id"), part.column("content"), pa.array(np.diff(bounds), pa.int64()), pa.array(hi), pa.array(lo), pa.array(sketch, pa.binary())], ["doc_id", "content", "n_shingles", "hi", "lo", "sketch"])


def set_batches(batches):
    """Full sets of the nodes' texts, sorted, with their registers."""
    for batch in batches:
        for part in slices(batch):
            value, bounds = shingles(part)
            sets = pa.ListArray.from_arrays(pa.array(bounds.astype(np.int32)), pa.array(value.view(np.int64)))
            sketch = [x.tobytes() for x in registers(value, bounds)]
            yield pa.RecordBatch.from_arrays([part.column("node"), pa.array(np.diff(bounds), pa.int64()), pa.array(sketch, pa.binary()), sets], ["node", "n", "sketch", "shingles"])


def chance(n_a: np.ndarray, n_b: np.ndarray) -> np.ndarray:
    """Probability that a register of two disjoint sets of these sizes agrees: the same zeros and mantissa."""
    a, b = np.maximum(n_a / BUCKETS, 0.05)[:, None], np.maximum(n_b / BUCKETS, 0.05)[:, None]
    upper, lower = 0.5 ** np.arange(40)[None, :], 0.5 ** np.arange(1, 41)[None, :]
    within = lambda n: (1 - lower) ** n - (1 - upper) ** n
    return (within(a) * within(b)).sum(axis=1) / (1 << MANTISSA)


def estimate(a: np.ndarray, b: np.ndarray, n_a: np.ndarray, n_b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Collision-corrected Jaccard of register rows, and the number of registers it rests on."""
    used = ((a != EMPTY) | (b != EMPTY)).sum(axis=1)
    agree = ((a == b) & (a != EMPTY)).sum(axis=1)
    share, by_chance = agree / np.maximum(used, 1), chance(n_a, n_b)
    return np.clip((share - by_chance) / (1 - by_chance), 0, 1), used


def possible_batches(percent: int):
    """Pairs whose estimate doesn't rule out the similarity."""

    def run(batches):
        for batch in batches:
            a, b = (np.frombuffer(b"".join(batch.column(c).to_pylist()), np.uint16).reshape(batch.num_rows, BUCKETS) for c in ("sketch_a", "sketch_b"))
            guess, used = estimate(a, b, *(np.asarray(batch.column(c)).astype(float) for c in ("n_a", "n_b")))
            j = percent / 100
            fine = pa.array(guess >= j - MARGIN * np.sqrt(j * (1 - j) / np.maximum(used, 1)) - 1 / np.maximum(used, 1))
            yield batch.filter(fine).select(["a", "b", "n_a", "n_b"])

    return run


def confirmed(pairs: DataFrame, sets: DataFrame, percent: int, used: list) -> DataFrame:
    """The pairs (a, b) that reach the similarity on their full sets.  ``sets`` is stored by node, so only pairs, and
    with them one side's registers or set, are shuffled."""
    side = lambda s, what: sets.select(F.col("node").alias(s), *what)
    known = pairs
    for s in "ab":
        known = known.join(side(s, [F.col("n").alias(f"n_{s}"), F.col("sketch").alias(f"sketch_{s}")]), s)
    known = known.where(F.least("n_a", "n_b") * 100 >= F.greatest("n_a", "n_b") * percent).select("a", "b", "n_a", "n_b", "sketch_a", "sketch_b")
    likely = staged(known.mapInArrow(possible_batches(percent), "a long, b long, n_a long, n_b long"), "likely")
    used.append(likely)
    both = likely
    for s in "ab":
        both = both.join(side(s, [F.col("shingles").alias(f"set_{s}")]), s)
    common = F.size(F.array_intersect("set_a", "set_b"))
    return both.withColumn("common", common).where(100 * F.col("common") >= percent * (F.col("n_a") + F.col("n_b") - F.col("common"))).select("a", "b")


def components(edges: DataFrame) -> DataFrame:
    """(node, label) for every node of an edge (a, b): the smallest node that it can reach."""
    both = staged(edges.select("a", "b").union(edges.select(F.col("b").alias("a"), F.col("a").alias("b"))).distinct(), "edges")
    labels = staged(both.groupBy(F.col("a").alias("node")).agg(F.min("b").alias("label")).withColumn("label", F.least("node", "label")), "labels")
    while True:
        near = both.join(labels.select(F.col("node").alias("b"), "label"), "b").groupBy(F.col("a").alias("node")).agg(F.min("label").alias("near"))
        step = labels.join(near, "node").select("node", F.col("label").alias("was"), F.least("label", "near").alias("label"))
        jump = labels.select(F.col("node").alias("label"), F.col("label").alias("next"))
        moved = staged(step.join(jump, "label").select("node", "was", F.least("label", "next").alias("label")), "labels")
        discard(labels)
        labels = moved.select("node", "label")
        if moved.where("was <> label").isEmpty():
            discard(both)
            return labels


def weighted(members: DataFrame) -> DataFrame:
    """(key, node, weight): in how many shared places a node stands, with repetition; the middle of a group has the most."""
    sizes = members.groupBy("key").agg(F.count("*").alias("n"))
    weights = members.join(sizes, "key").groupBy("node").agg(F.sum("n").alias("weight"))
    return members.join(weights, "node")


def cell_of(value: np.ndarray) -> np.ndarray:
    return (value.view(np.uint64) >> np.uint64(64 - CELL_BITS)).astype(np.int64)


def count_cells(batches):
    """How many shingles of the task's sets fall into each cell of the hash range."""
    total = np.zeros(1 << CELL_BITS, np.int64)
    for batch in batches:
        total += np.bincount(cell_of(np.asarray(batch.column("shingles").flatten())), minlength=len(total))
    cells = np.flatnonzero(total)
    yield pa.RecordBatch.from_arrays([pa.array(cells.astype(np.int32)), pa.array(total[cells])], ["cell", "c"])


def shingle_order(sets: DataFrame) -> np.ndarray:
    """For each cell of the hash range a level that rises with the number of shingles in it; a table of fixed size."""
    counts = sets.select("shingles").mapInArrow(count_cells, "cell int, c long").groupBy("cell").agg(F.sum("c").alias("c")).toArrow()
    level = np.zeros(1 << CELL_BITS, np.uint8)
    level[np.asarray(counts["cell"])] = np.minimum(255, 6 * np.log2(np.asarray(counts["c"]) + 1)).astype(np.uint8)
    return level


def beginning_batches(level: np.ndarray, percent: int):
    """(x, node, n, place): the shingles on which a node's links can depend, by rising level of their cells.

    Two sets of sizes n and m that link share at least a = percent (n + m) / (100 + percent) shingles, so in any order
    that all sets follow the first n - a + 1 of one and the first m - a + 1 of the other have one in common; a is at
    least percent n / 100.  Very common shingles lie in full cells, so they come last and few nodes meet on them."""

    def run(batches):
        for batch in batches:
            sets = batch.column("shingles")
            value, n = np.asarray(sets.flatten()), np.diff(np.asarray(sets.offsets))
            owner = np.repeat(np.arange(len(n)), n)
            order = np.lexsort((value, level[cell_of(value)], owner))
            place = np.arange(len(value)) - np.repeat(np.cumsum(n) - n, n) + 1
            keep = place <= (n + (-n * percent) // 100 + 1)[owner]  # n - ceil(n percent / 100) + 1
            own = owner[keep]
            yield pa.RecordBatch.from_arrays([pa.array(value[order[keep]]), batch.column("node").take(pa.array(own)), pa.array(n[own].astype(np.int64)), pa.array(place[keep].astype(np.int64))], ["x", "node", "n", "place"])

    return run


def link_nodes(members: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """(node, label) for the nodes of shared buckets."""
    labels = staged(members.select("node").distinct().withColumn("label", F.col("node")), "labels")
    for turn in range(PIVOT_ROUNDS + 1):
        used: list = []
        inside = members.join(labels, "node")
        if turn < PIVOT_ROUNDS:
            # The first pivots are the most central nodes, later ones any; each node meets one.
            first = F.col("weight") if turn == 0 else F.xxhash64("label", F.lit(turn))
            stats = inside.groupBy("key").agg(F.min("label").alias("low"), F.max("label").alias("high"), F.max(F.struct(first.alias("first"), "label", "node")).alias("pivot")).where("low <> high").select("key", "pivot")
            met = inside.join(stats, "key").where(F.col("label") != F.col("pivot.label")).groupBy("node").agg(F.max("pivot")["node"].alias("other"))
        else:
            met = remaining(inside, sets, percent, used)
        pairs = staged(met.select(F.least("node", "other").alias("a"), F.greatest("node", "other").alias("b")).distinct(), "pairs")
        links = staged(confirmed(pairs, sets, percent, used), "links")
        for done in (pairs, *used):
            discard(done)
        if not links.isEmpty():
            end = lambda s: labels.select(F.col("node").alias(s), F.col("label").alias(f"label_{s}"))  # noqa: E731, B023
            joined = components(links.join(end("a"), "a").join(end("b"), "b").select(F.col("label_a").alias("a"), F.col("label_b").alias("b")))
            renamed = joined.select(F.col("node").alias("label"), F.col("label").alias("new"))
            newer = staged(labels.join(renamed, "label", "left").select("node", F.coalesce("new", "label").alias("label")), "labels")
            discard(joined)
            discard(labels)
            labels = newer
        discard(links)
    return labels


def remaining(inside: DataFrame, sets: DataFrame, percent: int, used: list) -> DataFrame:
    """All pairs that can link between different components, among the nodes whose buckets hold several components.

    Pairs meet on a shingle of their shared beginnings (see ``beginning_batches``); for each shingle, one side leaves
    out the component that holds it most often."""
    mixed = inside.groupBy("key").agg(F.min("label").alias("a"), F.max("label").alias("b")).where("a <> b").select("key")
    here = staged(inside.join(mixed, "key").select("node", "label").distinct(), "mixed")
    own = sets.join(here.select("node"), "node", "left_semi").select("node", "shingles")
    begin = own.mapInArrow(beginning_batches(shingle_order(own), percent), "x long, node long, n long, place long")
    begin = staged(begin.join(here, "node").select("x", "node", "label", "n", "place"), "beginnings")
    shared = begin.groupBy("x").agg(F.min("label").alias("low"), F.max("label").alias("high")).where("low <> high").select("x")
    met = staged(begin.join(shared, "x"), "meeting")
    used += [here, begin, met]
    most = met.groupBy("x", "label").agg(F.count("*").alias("c")).groupBy("x").agg(F.max(F.struct("c", "label"))["label"].alias("most"))
    left = met.join(most, "x").where("label <> most").select("x", "node", "label", "n", "place")
    right = met.select("x", F.col("node").alias("other"), F.col("label").alias("its_label"), F.col("n").alias("m"), F.col("place").alias("its_place"))
    need = F.ceil((F.col("n") + F.col("m")) * percent / (100 + percent))
    fits = (F.col("label") != F.col("its_label")) & (F.col("place") <= F.col("n") - need + 1) & (F.col("its_place") <= F.col("m") - need + 1)
    fits = fits & (F.least("n", "m") * 100 >= F.greatest("n", "m") * percent)
    return left.join(right, "x").where(fits).select("node", "other")


def near_duplicates(docs: DataFrame, percent: int = PERCENT, text: str = "text") -> DataFrame:
    """doc_id, n_shingles, component_id, kept for every row of ``docs``; and content (a hash of the text) and chosen:
    true for the one text of each component that stays (repeated rows of it share it)."""
    texts = docs.select("doc_id", F.xxhash64(text).alias("content"), F.col(text).alias("text"))
    id_type = docs.schema["doc_id"].dataType.simpleString()
    sketches = staged(texts.mapInArrow(sketch_batches, f"doc_id {id_type}, content long, n_shingles long, hi long, lo long, sketch binary"), "sketches")
    filled = sketches.where("n_shingles > 0")
    least = F.min(F.struct(F.col("doc_id").isNull().alias("no"), "doc_id", "content"))
    nodes = filled.groupBy("hi", "lo").agg(least.alias("rep"), F.first("sketch").alias("sketch"))
    nodes = staged(nodes.withColumn("node", F.monotonically_increasing_id()), "nodes")
    band = lambda i: F.struct(i.alias("i"), F.substring("sketch", i * (2 * PER_BAND) + 1, F.lit(2 * PER_BAND)).alias("r"))
    bands = nodes.select("node", F.explode(F.transform(F.sequence(F.lit(0), F.lit(BANDS - 1)), band)).alias("x")).where(F.col("x.r") != F.lit(b"\xff" * (2 * PER_BAND)))
    bands = bands.select("node", F.xxhash64("x.i", "x.r").alias("key"))
    shared = bands.groupBy("key").agg(F.count("*").alias("n")).where("n > 1").select("key")
    found = staged(bands.join(shared, "key").select("key", "node"), "shared")
    members = staged(weighted(found), "members")
    discard(found)
    wanted = staged(nodes.join(members.select("node").distinct(), "node").select("node", F.col("rep.doc_id").alias("its_id"), F.col("rep.content").alias("its_content")), "wanted")
    at = texts.join(wanted, (F.col("content") == F.col("its_content")) & F.col("doc_id").eqNullSafe(F.col("its_id"))).select("node", "text")
    sets = at.mapInArrow(set_batches, "node long, n long, sketch binary, shingles array<long>")
    sets, drop = stored_by(sets, "node", "sets")  # repeated rows are one set
    labels = link_nodes(members, sets, percent)
    drop()
    for done in (members, wanted):
        discard(done)
    of_node = nodes.join(labels, "node", "left").select("hi", "lo", "rep", F.coalesce("label", "node").alias("label"))
    first = of_node.groupBy("label").agg(F.min("rep").alias("first"))
    by_set = of_node.join(first, "label").select("hi", "lo", "first")
    placed = filled.join(by_set, ["hi", "lo"]).select("doc_id", "n_shingles", F.col("first.doc_id").alias("component_id"), "content", (F.col("doc_id").eqNullSafe(F.col("first.doc_id")) & (F.col("content") == F.col("first.content"))).alias("chosen"))
    empty = sketches.where("n_shingles = 0").select("doc_id", "n_shingles", F.col("doc_id").alias("component_id"), "content", F.lit(True).alias("chosen"))
    return placed.union(empty).withColumn("kept", F.col("doc_id").eqNullSafe(F.col("component_id")))


def one_of_each_group(docs: DataFrame, percent: int, text: str = "text") -> DataFrame:
    """The rows of ``docs`` that stay: of each component one row, and every row without words."""
    found = near_duplicates(docs, percent, text).where("chosen").select("doc_id", "content", "n_shingles")
    chosen = staged(found.groupBy("doc_id", "content").agg(F.count_if(F.col("n_shingles") > 0).alias("times")), "chosen")
    chosen = chosen.select(F.col("doc_id").alias("__id"), F.col("content").alias("__content"), F.col("times").alias("__times"))
    rows = docs.withColumn("__own", F.xxhash64(text)).alias("d").join(chosen, (F.col("__own") == F.col("__content")) & F.col("d.doc_id").eqNullSafe(F.col("__id")))
    again = rows.where("__times > 1").dropDuplicates(["__id", "__content"])
    return rows.where("__times <= 1").union(again).select(*(F.col(f"d.`{c}`") for c in docs.columns))


def op5_near_dedup(docs: DataFrame) -> DataFrame:
    return near_duplicates(docs).select("doc_id", "n_shingles", "component_id", "kept")


OP5_SQL = rf"""
WITH RECURSIVE w AS (SELECT row_number() OVER () AS k, doc_id, regexp_extract_all(translate(coalesce(text, ''), '{A_TO_Z}', '{A_TO_Z.lower()}'), '[^\x20\x09-\x0D]+') AS w FROM documents),
s AS (SELECT k, CASE WHEN len(w) < 5 THEN [array_to_string(w, ' ')] ELSE list_distinct(list_transform(range(1, len(w) - 3), lambda i: array_to_string(w[i : i + 4], ' '))) END AS s FROM w WHERE len(w) > 0),
n AS (SELECT k, len(s) AS n FROM s),
e AS (SELECT k, hash(unnest(s)) AS x FROM s),
c AS (SELECT a.k AS a, b.k AS b, count(*) AS n FROM e a JOIN e b ON a.x = b.x AND a.k < b.k GROUP BY ALL),
l AS (SELECT a, b FROM c JOIN n p ON p.k = a JOIN n q ON q.k = b WHERE 100 * c.n >= 85 * (p.n + q.n - c.n)),
u AS (SELECT a, b FROM l UNION SELECT b, a FROM l),
r AS (SELECT k AS a, k AS b FROM w UNION SELECT r.a, u.b FROM r JOIN u ON u.a = r.b),
m AS (SELECT r.a AS k, min(w.doc_id) AS component_id FROM r JOIN w ON w.k = r.b GROUP BY r.a)
SELECT doc_id, coalesce(n.n, 0)::BIGINT AS n_shingles, component_id, doc_id = component_id AS kept FROM w JOIN m USING (k) LEFT JOIN n USING (k)
"""
