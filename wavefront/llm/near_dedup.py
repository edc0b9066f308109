"""MinHash near-dedup of weighted shingle bags.

*Signatures.*  A text's bag holds its five-word shingles with their counts.  The weight axis
is cut at 1, 2, 4, 8, ...; every shingle has on each dyadic interval a Poisson process whose
rate is the interval's length, and each of its points carries a weight cell inside the
interval and one of the signature's components, all derived from hashes of (shingle, interval,
number of the point).  A point counts for a text when its cell lies within the shingle's
weight; each component keeps the earliest such point.  Two texts agree in a component with a
probability equal to their weighted Jaccard similarity.  Points are drawn in time order and
only until every component is filled, so heavy weights cost a logarithm.

*Candidates.*  ``BANDS`` bands of ``ROWS`` components; texts in one bucket are candidates.  A
bucket is not expanded into pairs: texts are ranked by how many texts they meet in all their
buckets, each bucket's members are checked against its highest-ranked text (the hub that most
of them resemble), and links close into components.  Members that stay outside their
hub's component are then compared with all the hub's members in blocks of bounded size, exactly,
by matrix products; no pair is written out but a link.  No cap: every member is linked or compared.

*Verification.*  Multiset overlap of whole texts, exact: min-sum over max-sum of the counts.

Work is per distinct text; copies only share its result.

Defined cases: words are white-space separated and lower-cased; fewer than five words make
one shingle; null texts count as empty, and texts without words resemble each other fully;
repeated rows and null ids take part; an empty table gives no rows; other columns are ignored
by ``classes`` and kept by ``keep_one``.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from . import linking, shared

WORDS, SIMILARITY = 5, 0.8
BANDS, ROWS = 40, 6
COMPONENTS = BANDS * ROWS
#: A pair whose signatures agree in fewer components than five standard deviations below is not verified.
AGREEING = int(COMPONENTS * (SIMILARITY - 5 * (SIMILARITY * (1 - SIMILARITY) / COMPONENTS) ** 0.5))
BATCH_TEXTS, BATCH_WORDS = 256, 200_000
CACHED_WORDS = 250_000
STRAYS, MEMBERS = 256, 1024

_U = np.uint64


def mixed(x: np.ndarray) -> np.ndarray:
    """A 64-bit finaliser (multiply and shift), vectorised."""
    x = (x ^ (x >> _U(30))) * _U(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> _U(27))) * _U(0x94D049BB133111EB)
    return x ^ (x >> _U(31))


_TURN = mixed(np.arange(1, 65, dtype=np.uint64) * _U(0x9E3779B97F4A7C15)) | _U(1)


class WordHashes(dict):
    def __missing__(self, word: str) -> int:
        if len(self) >= CACHED_WORDS:
            self.clear()
        made = self[word] = xxhash.xxh64_intdigest(word.encode("utf-8", "surrogatepass"))
        return made


_WORDS = WordHashes()


def bag(text: str | None, words: int = WORDS) -> tuple[np.ndarray, np.ndarray]:
    """(sorted distinct shingle hashes, counts) of a whole text."""
    parts = (text or "").lower().split()
    if not parts:
        return np.zeros(0, np.uint64), np.zeros(0, np.int64)
    hashes = np.fromiter(map(_WORDS.__getitem__, parts), np.uint64, len(parts))
    width = min(words, len(parts))
    n = len(parts) - width + 1
    total = np.zeros(n, np.uint64)
    for k in range(width):
        total += hashes[k : k + n] * _TURN[k]
    return np.unique(mixed(total + _U(width)), return_counts=True)


def overlap(a: tuple[np.ndarray, np.ndarray], b: tuple[np.ndarray, np.ndarray]) -> float:
    """Weighted Jaccard similarity of two bags; two empty bags are alike."""
    total = int(a[1].sum() + b[1].sum())
    if not total:
        return 1.0
    at = np.searchsorted(b[0], a[0])
    at[at == len(b[0])] = 0
    met = b[0][at] == a[0] if len(b[0]) else np.zeros(len(a[0]), bool)
    common = int(np.minimum(a[1][met], b[1][at[met]]).sum())
    return common / (total - common)


def signatures(bags: list[tuple[np.ndarray, np.ndarray]], size: int = COMPONENTS) -> np.ndarray:
    """One row of ``size`` 64-bit components per bag; an empty bag has zeros."""
    sizes = np.array([len(h) for h, _ in bags])
    out = np.zeros((len(bags), size), np.uint64)
    if not sizes.sum():
        return out
    doc = np.repeat(np.arange(len(bags)), sizes)
    shingle, weight = np.concatenate([h for h, _ in bags]), np.concatenate([c for _, c in bags])
    levels = [(doc, mixed(shingle ^ _TURN[0]), np.ones(len(doc)), np.zeros(len(doc), np.int64), weight)]
    low = 1
    for k in range(1, 63):
        held = weight > low
        if not held.any():
            break
        levels.append((doc[held], mixed(shingle[held] ^ _TURN[k]), np.full(held.sum(), float(low)), np.full(held.sum(), low), weight[held]))
        low *= 2
    doc, seed, rate, floor, weight = (np.concatenate(x) for x in zip(*levels))
    total = np.bincount(doc, np.minimum(weight - floor, rate), len(bags))
    first = np.full(len(bags) * size, np.inf)
    step = size / np.maximum(total, 1)
    limit = step * (np.log(size) + 1)
    time, turn = np.zeros(len(doc)), np.zeros(len(doc), np.uint64)
    waiting = np.arange(len(doc))
    fresh = True
    while len(waiting):
        live = waiting
        if fresh:  # next point of every process; later only of those whose last point was used
            time[live], turn[live] = _next(time[live], seed[live], turn[live], rate[live])
        live = live[time[live] <= limit[doc[live]]]
        while len(live):
            draw = mixed(seed[live] ^ (turn[live] * _U(0xD6E8FEB86659FD93)))
            cell = floor[live] + 1 + ((draw >> _U(40)).astype(np.float64) / (1 << 24) * rate[live]).astype(np.int64)
            slot = ((draw & _U(0xFFFFFFFF)) * _U(size) >> _U(32)).astype(np.int64)
            counted = cell <= weight[live]
            np.minimum.at(first, (doc[live] * size + slot)[counted], time[live][counted])
            time[live], turn[live] = _next(time[live], seed[live], turn[live], rate[live])
            live = live[time[live] <= limit[doc[live]]]
        open_docs = np.isinf(first.reshape(-1, size)).any(axis=1) & (sizes > 0)
        limit = np.where(open_docs, limit + step, limit)
        waiting, fresh = waiting[open_docs[doc[waiting]]], False
    filled = sizes > 0
    out[filled] = first.reshape(-1, size)[filled].view(np.uint64)
    return out


def _next(time: np.ndarray, seed: np.ndarray, turn: np.ndarray, rate: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    turn = turn + _U(1)
    uniform = ((mixed(seed + turn * _U(0x9E3779B97F4A7C15)) >> _U(11)).astype(np.float64) + 0.5) / (1 << 53)
    return time - np.log(uniform) / rate, turn


def band_keys(signature: np.ndarray, bands: int = BANDS, rows: int = ROWS) -> np.ndarray:
    parts = signature.reshape(len(signature), bands, rows)
    total = np.zeros(parts.shape[:2], np.uint64)
    for k in range(rows):
        total += mixed(parts[:, :, k]) * _TURN[k]
    return mixed(total + np.arange(1, bands + 1, dtype=np.uint64) * _U(0x9E3779B97F4A7C15)).view(np.int64)


def sketches(signature: np.ndarray) -> np.ndarray:
    """One byte per component, enough to estimate agreement."""
    return (mixed(signature) >> _U(56)).astype(np.uint8)


# --- Spark --------------------------------------------------------------------------


def node_of(text: Column) -> Column:
    """Identity of a text: 16 bytes."""
    return F.unhex(F.md5(F.coalesce(text, F.lit("")).cast("binary")))


def signed(docs: DataFrame) -> DataFrame:
    """(doc_id, node, bands, sketch) for every row."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        shared.claim_worker("near_dedup", _WORDS.clear)
        for batch in batches:
            at = 0
            while at < len(batch):
                bags, held, stop = [], 0, at
                while stop < len(batch) and len(bags) < BATCH_TEXTS and held < BATCH_WORDS:
                    bags.append(bag(batch.column(2)[stop].as_py()))
                    held += len(bags[-1][0])
                    stop += 1
                signature = signatures(bags)
                keys = band_keys(signature)
                part = batch.slice(at, stop - at)
                yield pa.RecordBatch.from_arrays(
                    [
                        part.column(0),
                        part.column(1),
                        pa.ListArray.from_arrays(pa.array(np.arange(0, keys.size + 1, BANDS), pa.int32()), pa.array(keys.ravel())),
                        pa.array([row.tobytes() for row in sketches(signature)], pa.binary()),
                    ],
                    ["doc_id", "node", "bands", "sketch"],
                )
                at = stop

    kind = docs.schema["doc_id"].dataType.simpleString()
    return docs.select("doc_id", node_of(F.col("text")).alias("node"), "text").mapInArrow(run, f"doc_id {kind}, node binary, bands array<long>, sketch binary")


def verified(pairs: DataFrame, texts: DataFrame, similarity: float = SIMILARITY) -> DataFrame:
    """The (a, b) of ``pairs`` whose texts overlap enough; ``texts`` is (node, text), one row per node."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: tuple[bytes, tuple] | None = None
        for batch in batches:
            keep = np.zeros(len(batch), bool)
            for k in range(len(batch)):
                a = batch.column(0)[k].as_py()
                if held is None or held[0] != a:
                    held = (a, bag(batch.column(2)[k].as_py()))
                keep[k] = overlap(held[1], bag(batch.column(3)[k].as_py())) >= similarity
            yield batch.select([0, 1]).filter(pa.array(keep))

    named = pairs.join(texts.select(F.col("node").alias("b"), F.col("text").alias("text_b")), "b").join(texts.select(F.col("node").alias("a"), F.col("text").alias("text_a")), "a")
    return named.select("a", "b", "text_a", "text_b").sortWithinPartitions("a").mapInArrow(run, "a binary, b binary")


def promising(pairs: DataFrame, marks: DataFrame, agreeing: int = AGREEING) -> DataFrame:
    """``pairs`` (a, b) whose signatures agree often enough to be worth verifying."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if len(batch):
                a, b = (np.frombuffer(b"".join(batch.column(k).to_pylist()), np.uint8).reshape(len(batch), -1) for k in (2, 3))
                yield batch.select([0, 1]).filter(pa.array((a == b).sum(axis=1) >= agreeing))

    named = pairs.join(marks.select(F.col("node").alias("a"), F.col("sketch").alias("sketch_a")), "a").join(marks.select(F.col("node").alias("b"), F.col("sketch").alias("sketch_b")), "b")
    return named.select("a", "b", "sketch_a", "sketch_b").mapInArrow(run, "a binary, b binary")


def links(docs: DataFrame, base: DataFrame, similarity: float = SIMILARITY) -> DataFrame:
    """(a, b): verified links that connect exactly the texts that any chain of links connects."""
    texts = shared.durable(base.groupBy("node").agg(F.first("bands").alias("bands"), F.first("sketch").alias("sketch")), "texts")
    marks = texts.select("node", "sketch")
    members = texts.select("node", F.explode("bands").alias("bucket"))
    buckets = members.groupBy("bucket").agg(F.count(F.lit(1)).alias("size")).where("size > 1")
    members = shared.durable(members.join(buckets, "bucket"), "members")
    ranks = members.groupBy("node").agg(F.sum("size").alias("meets"))
    ranked = shared.durable(members.join(ranks, "node").select("bucket", "node", "meets"), "ranked")
    hubs = ranked.groupBy("bucket").agg(F.max(F.struct("meets", "node")).getField("node").alias("hub"))
    star = shared.durable(ranked.join(hubs, "bucket").select("hub", "node").distinct(), "star")
    first = shared.durable(promising(star.where("node <> hub").select(F.col("hub").alias("a"), F.col("node").alias("b")), marks), "pairs")
    wanted = docs.select(node_of(F.col("text")).alias("node"), "text")

    def texts_of(nodes: DataFrame) -> DataFrame:
        return wanted.join(shared.small_side(nodes.distinct()), "node", "left_semi").groupBy("node").agg(F.first("text").alias("text"))

    ends = first.select(F.explode(F.array("a", "b")).alias("node"))
    found = shared.durable(verified(first, shared.durable(texts_of(ends), "verify"), similarity), "found")
    label = linking.components(found)
    labelled = shared.durable(
        star.join(label.select(F.col("key").alias("node"), "component"), "node", "left")
        .join(label.select(F.col("key").alias("hub"), F.col("component").alias("hub_component")), "hub", "left")
        .select("hub", "node", F.coalesce("component", "node").alias("own"), (F.coalesce("component", "node") != F.coalesce("hub_component", "hub")).alias("stray")),
        "labelled",
    )
    mixed_hubs = labelled.groupBy("hub").agg(F.count_if("stray").alias("strays"), F.count(F.lit(1)).alias("members")).where("strays > 0 and members > 2")
    sizes = mixed_hubs.select("hub", F.ceil(F.col("strays") / STRAYS).cast("int").alias("s_parts"), F.ceil(F.col("members") / MEMBERS).cast("int").alias("m_parts"))
    touched = shared.durable(labelled.join(sizes, "hub"), "touched")
    bags = shared.durable(elements(texts_of(touched.select("node"))), "bags")
    return found.unionByName(shared.durable(across(touched, bags, similarity), "across"))


def elements(texts: DataFrame) -> DataFrame:
    """(node, items): a bag as a set, the k-th copy of a shingle being an item of its own."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            made = []
            for text in batch.column(1):
                hashes, counts = bag(text.as_py())
                copy = np.arange(counts.sum()) - np.repeat(np.cumsum(counts) - counts, counts)
                made.append(mixed(np.repeat(hashes, counts) + copy.astype(np.uint64) * _TURN[7]).tobytes())
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(made, pa.binary())], ["node", "items"])

    return texts.select("node", "text").mapInArrow(run, "node binary, items binary")


def across(touched: DataFrame, bags: DataFrame, similarity: float = SIMILARITY) -> DataFrame:
    """Links between a hub's strays and its members of other components, compared in blocks.

    A block holds at most about ``STRAYS`` by ``MEMBERS`` texts; overlaps are one matrix product of
    item incidences, and a stray yields one link per component it meets, not every pair.
    """

    def run(table: pa.Table) -> pa.Table:
        stray = table.column("is_stray").to_numpy(zero_copy_only=False)
        nodes, own = table.column("node").to_pylist(), table.column("own").to_pylist()
        sets = [np.frombuffer(x, np.uint64) for x in table.column("items").to_pylist()]
        size = np.array([len(x) for x in sets], np.float64)
        doc = np.repeat(np.arange(len(sets)), size.astype(np.int64))
        _, code, often = np.unique(np.concatenate(sets) if sets else np.zeros(0, np.uint64), return_inverse=True, return_counts=True)
        shared_items = often[code] > 1
        doc, code = doc[shared_items], code[shared_items]
        _, code = np.unique(code, return_inverse=True)
        xs, ys = np.flatnonzero(stray), np.flatnonzero(~stray)
        place = np.zeros(len(sets), np.int64)
        place[xs], place[ys] = np.arange(len(xs)), np.arange(len(ys))
        common = np.zeros((len(xs), len(ys)), np.float64)
        order = np.argsort(code, kind="stable")
        doc, code = doc[order], code[order]
        width = 2048
        for low in range(0, int(code[-1]) + 1 if len(code) else 0, width):
            at = slice(*np.searchsorted(code, [low, low + width]))
            x, y = np.zeros((len(xs), width), np.float32), np.zeros((len(ys), width), np.float32)
            side = stray[doc[at]]
            x[place[doc[at][side]], code[at][side] - low] = 1
            y[place[doc[at][~side]], code[at][~side] - low] = 1
            common += x @ y.T
        union = size[xs][:, None] + size[ys][None, :] - common
        linked = np.where(union > 0, common / np.maximum(union, 1), 1.0) >= similarity
        a, b = [], []
        for i in np.flatnonzero(linked.any(axis=1)):
            met = {own[xs[i]]}
            for j in np.flatnonzero(linked[i]):
                if own[ys[j]] not in met:
                    met.add(own[ys[j]])
                    a.append(nodes[xs[i]])
                    b.append(nodes[ys[j]])
        return pa.table({"a": pa.array(a, pa.binary()), "b": pa.array(b, pa.binary())})

    key = F.xxhash64("node")
    strays = touched.where("stray").withColumn("s", F.pmod(key, F.col("s_parts"))).withColumn("m", F.explode(F.sequence(F.lit(0).cast("long"), F.col("m_parts").cast("long") - 1)))
    members = touched.withColumn("m", F.pmod(key, F.col("m_parts"))).withColumn("s", F.explode(F.sequence(F.lit(0).cast("long"), F.col("s_parts").cast("long") - 1)))
    rows = strays.select("hub", "s", "m", "node", "own", F.lit(True).alias("is_stray")).unionByName(members.select("hub", "s", "m", "node", "own", F.lit(False).alias("is_stray")))
    return rows.join(bags, "node").groupBy("hub", "s", "m").applyInArrow(run, "a binary, b binary")


def classes(docs: DataFrame, similarity: float = SIMILARITY) -> DataFrame:
    """(doc_id, node, class_id) for every row; ``class_id`` is the smallest id of the class."""
    shared.modest_batches(docs.sparkSession)
    base = shared.durable(signed(docs), "signed")
    label = linking.components(links(docs, base, similarity))
    rows = base.select("doc_id", "node").join(label.select(F.col("key").alias("node"), "component"), "node", "left").select("doc_id", "node", F.coalesce("component", "node").alias("component"))
    rows = shared.durable(rows, "classed")
    least = shared.durable(rows.groupBy("component").agg(F.min("doc_id").alias("class_id"), F.min(F.struct("doc_id", "node")).alias("keeper")), "least")  # written, so that a hot class is split in the join
    return rows.join(least, "component").select("doc_id", "node", "class_id", F.col("keeper").eqNullSafe(F.struct("doc_id", "node")).alias("kept"))


def keep_one(docs: DataFrame, similarity: float = SIMILARITY) -> DataFrame:
    """``docs`` with one row of each class: the one of the smallest id."""
    keepers = shared.durable(classes(docs, similarity).where("kept").groupBy("doc_id", "node").agg(F.count(F.lit(1)).alias("rows")), "keepers").select(F.col("doc_id").alias("k_doc_id"), F.col("node").alias("k_node"), "rows")
    whole = shared.packed(docs, "doc_id", "text").withColumn("node", node_of(F.col("text"))).drop("text")
    kept = whole.join(keepers, F.col("doc_id").eqNullSafe(F.col("k_doc_id")) & (F.col("node") == F.col("k_node")))
    single = kept.where("rows = 1").select("row")
    repeated = kept.where("rows > 1").groupBy("doc_id", "node").agg(F.first("row").alias("row")).select("row")
    has_repeats = not keepers.where("rows > 1").isEmpty()
    return shared.unpacked(single.unionByName(repeated) if has_repeats else single, docs.columns)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return classes(shared.table(spark, sf_dir, "documents")).select("doc_id", "class_id", "kept")
