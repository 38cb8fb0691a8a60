"""Near-duplicate documents: universal hash minima in bands, sketches and full sets to verify, components.

Documents of equal shingle sets form one class, named by a hash of the set; everything below works on
classes. First, each class is compared with one leader: of the smallest classes of its buckets, the one
with which it shares most bands. Buckets that still hold several components are open. Classes that open
buckets connect form a cluster, and within a cluster all pairs of different components are compared,
in cells of two blocks of bounded size; a cell gives links only, never its pairs.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass
from math import ceil, sqrt

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hopindex.llm.common import durable, mix, release, runs
from hopindex.llm.components import components

WIDTH = 5
PERCENT = 80
#: Minima of a set, one bit of its sketch each; the chance that two sets just similar enough share no band, at most.
MINIMA, MISS = 448, 1e-6
#: Standard deviations by which the sketches of similar sets may differ more than on average (a chance of 3e-9).
DEVIATIONS = 5.85
#: Classes, and shingles, of a block of a cluster.
BLOCK, BLOCK_SHINGLES = 512, 2_000_000
#: Bits of the filter by which executors choose the documents whose full sets are needed (2 MB).
FILTER = 1 << 24
_CHUNK = 2_000_000
_ODD = mix(np.arange(1, 4097)) | np.uint64(1)


@dataclass(frozen=True)
class Plan:
    """Bands of so many minima, and the most bits in which the sketches of two similar sets differ.

    At 80 percent: 64 bands of 7, which miss a pair with a probability of 3e-7, and 82 bits of 448.
    """

    bands: int
    rows: int
    far: int

    @classmethod
    def of(cls, percent: int) -> Plan:
        p = min(max(percent, 1), 100) / 100
        rows = max((r for r in range(1, 17) if (1 - p**r) ** (MINIMA // r) <= MISS), default=1)
        bands = MINIMA // rows
        n, q = bands * rows, (1 - p) / 2
        return cls(bands, rows, ceil(n * q + DEVIATIONS * sqrt(n * q * (1 - q))))

    @property
    def words(self) -> int:
        return -(-self.bands * self.rows // 64)


class WordHashes(dict):
    """64-bit hashes of words, remembered for a bounded number of words."""

    MOST = 100_000

    def __missing__(self, word: bytes) -> int:
        if len(self) >= self.MOST:
            self.clear()
        self[word] = h = xxhash.xxh64_intdigest(word)
        return h


def shingle_sets(texts: list[bytes | None], width: int, known: WordHashes) -> list[np.ndarray]:
    """The distinct shingle hashes of each text; fewer words than `width` make one shingle, none make none."""
    words: list[bytes] = []
    counts = []
    for t in texts:
        own = (t or b"").lower().split()
        counts.append(len(own))
        words += own
    hashes = np.fromiter(map(known.__getitem__, words), np.uint64, len(words))
    del words
    rolled = np.zeros(len(hashes), np.uint64)
    for k in range(width):
        rolled[: max(0, len(hashes) - k)] += hashes[k:] * _ODD[k]
    rolled = mix(rolled)
    out, at = [], 0
    for n in counts:
        if n >= width:
            out.append(np.unique(rolled[at : at + n - width + 1]))
        elif n:
            out.append(mix((hashes[at : at + n] * _ODD[:n]).sum(keepdims=True) + np.uint64(n)))
        else:
            out.append(rolled[:0])
        at += n
    return out


class Signer:
    def __init__(self, bands: int, rows: int):
        k = bands * rows
        self.bands, self.rows = bands, rows
        self.factors = mix(np.arange(10_000, 10_000 + k)) | np.uint64(1)
        self.offsets = mix(np.arange(20_000, 20_000 + k))

    def minima(self, shingles: np.ndarray) -> np.ndarray:
        low = np.full(len(self.factors), np.iinfo(np.uint64).max, np.uint64)
        for at in range(0, len(shingles), 1024):
            values = self.factors[:, None] * shingles[None, at : at + 1024]
            values += self.offsets[:, None]
            np.minimum(low, values.min(axis=1), out=low)
        return low

    def sign(self, shingles: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """A key for each band and the sketch, one bit a minimum."""
        low = mix(self.minima(shingles))
        keys = mix((low.reshape(self.bands, self.rows) * _ODD[: self.rows]).sum(axis=1) + np.arange(self.bands, dtype=np.uint64))
        bits = np.zeros(-(-len(low) // 64) * 64, np.uint8)
        bits[: len(low)] = (low & np.uint64(1)).astype(np.uint8)
        return keys, np.packbits(bits, bitorder="little").view(np.uint64)


def _set_hash(shingles: np.ndarray) -> np.ndarray:
    return mix(shingles.sum(keepdims=True) + mix(np.array([len(shingles)])))


def _chunks(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[pa.RecordBatch, list[bytes | None]]]:
    """Slices of batches of bounded text, of which only one at a time is Python's."""
    for batch in batches:
        size = pc.fill_null(pc.binary_length(batch.column("text")), 0).to_numpy()
        part = np.cumsum(size, dtype=np.int64) // _CHUNK
        edges = np.flatnonzero(np.r_[True, part[1:] != part[:-1], True][: len(part) + 1]) if len(part) else []
        for a, b in zip(edges[:-1], edges[1:], strict=True):
            own = batch.slice(int(a), int(b - a))
            yield own, own.column("text").cast(pa.binary()).to_pylist()


def _lists(parts: list[np.ndarray]) -> pa.Array:
    ends = np.cumsum([0, *map(len, parts)])
    flat = np.concatenate([*parts, np.zeros(0, np.uint64)]).view(np.int64)
    return pa.ListArray.from_arrays(pa.array(ends, pa.int32()), pa.array(flat))


def signatures(docs: DataFrame, width: int = WIDTH, plan: Plan = Plan.of(PERCENT)) -> DataFrame:
    """doc_id, row, n_shingles, class, bands and sketch of each row; empty texts have empty bands and sketch."""

    def sign(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known, signer = WordHashes(), Signer(plan.bands, plan.rows)
        for batch, texts in _chunks(batches):
            sets = shingle_sets(texts, width, known)
            signed = [signer.sign(s) if len(s) else (s, s) for s in sets]
            names = np.concatenate([_set_hash(s) for s in sets]).view(np.int64)
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("row"), pa.array([len(s) for s in sets], pa.int64()), pa.array(names), _lists([x[0] for x in signed]), _lists([x[1] for x in signed])], ["doc_id", "row", "n_shingles", "class", "bands", "sketch"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").withColumn("row", _row()).mapInArrow(sign, "doc_id long, row long, n_shingles long, class long, bands array<long>, sketch array<long>")


def _row():
    """A name of a row: rows of the same id and text share it."""
    return F.xxhash64(F.col("doc_id").cast("long"), F.col("text"))


def _place(row: str):
    return F.pmod(F.col(row), F.lit(FILTER))


def _bits(rows: DataFrame) -> DataFrame:
    """A filter of fixed size over names of rows (row): (part, bits), 512 rows of 4096 bytes at most."""
    places = rows.select(_place("row").alias("place")).groupBy(F.shiftright("place", 15).alias("part"))
    return places.agg(F.bitmap_construct_agg(F.pmod("place", F.lit(32768))).alias("bits"))


def _marks(rows: DataFrame) -> np.ndarray:
    """The same in one array."""
    bits = np.zeros(FILTER // 8, np.uint8)
    for r in _bits(rows).toLocalIterator():
        bits[r["part"] * 4096 : (r["part"] + 1) * 4096] = np.frombuffer(r["bits"], np.uint8)
    return bits


def _passing(marks: np.ndarray, at: np.ndarray) -> np.ndarray:
    return (marks[at >> 3] >> (at & 7) & 1).astype(bool)


def _full_sets(docs: DataFrame, classes: DataFrame, wanted: DataFrame, width: int) -> DataFrame:
    """(class, shingles) of the wanted classes, from the text of one member of each.

    A filter of fixed size over the members' names goes to the executors, so texts aren't shuffled; what
    passes it by chance is dropped by the join with the wanted classes.
    """
    sent = docs.sparkSession.sparkContext.broadcast(_marks(classes.join(wanted, "class", "left_semi")))

    def build(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known, marks = WordHashes(), sent.value
        for batch, texts in _chunks(batches):
            passed = _passing(marks, batch.column("place").to_numpy())
            sets = [s for s in shingle_sets([t for t, p in zip(texts, passed, strict=True) if p], width, known) if len(s)]
            if sets:
                yield pa.RecordBatch.from_arrays([pa.array(np.concatenate([_set_hash(s) for s in sets]).view(np.int64)), _lists(sets)], ["class", "shingles"])

    own = docs.select("text", _row().alias("row")).select("text", _place("row").alias("place"))
    sets = own.mapInArrow(build, "class long, shingles array<long>")
    return sets.join(wanted, "class", "left_semi").groupBy("class").agg(F.first("shingles").alias("shingles"))


def _near(a: str, b: str, plan: Plan, percent: int):
    """Sizes that allow the similarity, and sketches that don't differ too much."""
    n, m = F.col(f"{a}.n_shingles"), F.col(f"{b}.n_shingles")
    differ = sum((F.bit_count(F.col(f"{a}.sketch")[k].bitwiseXOR(F.col(f"{b}.sketch")[k])) for k in range(plan.words)), F.lit(0))
    return (100 * F.least(n, m) >= percent * F.greatest(n, m)) & (differ <= plan.far)


def _led(crowd: DataFrame, brief: DataFrame, sets: DataFrame, percent: int, plan: Plan) -> DataFrame:
    """Links between classes and their leaders."""
    shared = crowd.filter("class <> low").groupBy("class", "low").count()
    pairs = shared.groupBy("class").agg(F.max(F.struct("count", "low"))["low"].alias("b")).withColumnRenamed("class", "a")
    one = brief.select(F.col("class").alias("a"), F.struct("n_shingles", "sketch").alias("p"))
    two = brief.select(F.col("class").alias("b"), F.struct("n_shingles", "sketch").alias("q"))
    close = pairs.join(one, "a").join(two, "b").filter(_near("p", "q", plan, percent)).select("a", "b")
    full = close.join(sets.select(F.col("class").alias("a"), F.col("shingles").alias("x")), "a").join(sets.select(F.col("class").alias("b"), F.col("shingles").alias("y")), "b")
    common = F.size(F.array_intersect("x", "y"))
    return full.filter(100 * common >= percent * (F.size("x") + F.size("y") - common)).select("a", "b")


def cell_links(cross: bool, block: np.ndarray, names: np.ndarray, roots: np.ndarray, sketches: np.ndarray, sets: list[np.ndarray], percent: int, far: int) -> list[tuple[int, int]]:
    """Links that join different components of a cell: of the pairs of its two blocks, or within its one."""
    size = np.array([len(s) for s in sets])
    starts = np.cumsum(size) - size
    flat = np.unique(np.concatenate(sets), return_inverse=True)[1]
    mark = np.zeros(int(flat.max()) + 1, np.int32)
    root, links = np.unique(roots, return_inverse=True)[1], []
    order = np.arange(len(names))
    for p in order[block == block.min()] if cross else order:
        others = order[block != block[p]] if cross else order[p + 1 :]
        others = others[root[others] != root[p]]
        if not len(others):
            continue
        small, large = np.minimum(size[others], size[p]), np.maximum(size[others], size[p])
        others = others[100 * small >= percent * large]
        others = others[np.bitwise_count(sketches[others] ^ sketches[p]).sum(axis=1, dtype=np.int32) <= far]
        if not len(others):
            continue
        own = flat[starts[p] : starts[p] + size[p]]
        mark[own] = 1
        n = size[others]
        held = mark[flat[np.repeat(starts[others], n) + runs(n)]]
        common = np.add.reduceat(held, np.cumsum(n) - n)
        mark[own] = 0
        for q in others[100 * common >= percent * (n + size[p] - common)]:
            if root[q] != root[p]:
                links.append((int(names[p]), int(names[q])))
                root[root == root[q]] = root[p]
    return links


def _cells(rows: DataFrame, percent: int, far: int) -> DataFrame:
    """Links of all cells; rows are sorted by cell (cluster, i, j) within their partitions."""

    def compare(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def closed(parts: list[pa.RecordBatch]) -> pa.RecordBatch:
            cell = pa.Table.from_batches(parts).combine_chunks()
            get = lambda c: cell.column(c).to_numpy()
            lists = lambda c: [x.values.to_numpy().view(np.uint64) for x in cell.column(c)]
            links = cell_links(get("i")[0] != get("j")[0], get("block"), get("class"), get("root"), np.stack(lists("sketch")), lists("shingles"), percent, far) if len(cell) > 1 else []
            return pa.RecordBatch.from_arrays([pa.array([x[k] for x in links], pa.int64()) for k in (0, 1)], ["a", "b"])

        parts: list[pa.RecordBatch] = []
        last: tuple | None = None
        for batch in batches:
            keys = [batch.column(c).to_numpy() for c in ("cluster", "i", "j")]
            change = np.flatnonzero(np.any([k[1:] != k[:-1] for k in keys], axis=0)) + 1
            edges = [0, *change.tolist(), batch.num_rows]
            for low, high in zip(edges, edges[1:], strict=False):
                if low == high:
                    continue
                key = tuple(int(k[low]) for k in keys)
                if parts and key != last:
                    yield closed(parts)
                    parts = []
                last = key
                parts.append(batch.slice(low, high - low))
        if parts:
            yield closed(parts)

    return rows.repartition("cluster", "i", "j").sortWithinPartitions("cluster", "i", "j").mapInArrow(compare, "a long, b long")


def _rest(crowd: DataFrame, links: DataFrame, brief: DataFrame, sets: DataFrame, percent: int, plan: Plan) -> DataFrame:
    """Links between components that share an open bucket."""
    found = components(links)
    rooted = crowd.select("key", "class", "low").join(found, F.col("class") == F.col("node"), "left").withColumn("root", F.coalesce("root", "class")).drop("node")
    still = rooted.groupBy("key").agg(F.min("root").alias("r0"), F.max("root").alias("r1")).filter("r0 < r1").select("key")
    open_rows = durable(rooted.join(still, "key").select("class", "low", "root").distinct())
    clusters = components(open_rows.select(F.col("class").alias("a"), F.col("low").alias("b")))
    members = open_rows.select("class", "root").distinct().join(clusters.withColumnRenamed("root", "cluster"), F.col("class") == F.col("node"), "left").drop("node")
    members = durable(members.withColumn("cluster", F.coalesce("cluster", "class")).join(brief, "class"))
    release(found, open_rows, clusters)
    sizes = members.groupBy("cluster").agg(F.greatest(F.ceil(F.count(F.lit(1)) / BLOCK), F.ceil(F.sum("n_shingles") / BLOCK_SHINGLES)).cast("int").alias("blocks"))
    placed = members.join(sizes, "cluster").withColumn("block", F.pmod(F.xxhash64("class"), F.col("blocks")).cast("int"))
    placed = placed.join(sets, "class").withColumn("other", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))
    out = durable(_cells(placed.select("cluster", F.least("block", "other").alias("i"), F.greatest("block", "other").alias("j"), "block", "class", "root", "sketch", "shingles"), percent, plan.far))
    release(members)
    return out


def _judged(docs: DataFrame, width: int, percent: int) -> DataFrame:
    """doc_id, row, n_shingles and class of each row of docs, and the root of its class: what links join has one root.
    Rows without shingles have no root."""
    plan = Plan.of(percent)
    signed = durable(signatures(docs, width, plan))
    classes = durable(signed.filter("n_shingles > 0").groupBy("class").agg(F.min("row").alias("row"), F.first("n_shingles").alias("n_shingles"), F.first(F.struct("bands", "sketch")).alias("s")))
    slim = durable(signed.select("doc_id", "row", "n_shingles", "class"))
    release(signed)
    brief = durable(classes.select("class", "row", "n_shingles", F.col("s.sketch").alias("sketch")))
    banded = classes.select("class", F.explode("s.bands").alias("key"))
    heads = banded.groupBy("key").agg(F.min("class").alias("low"), F.max("class").alias("high")).filter("low < high").drop("high")
    crowd = durable(banded.join(heads, "key"))
    release(classes)
    sets = durable(_full_sets(docs, brief, crowd.select("class").distinct(), width))
    brief = brief.drop("row")
    links = durable(_led(crowd, brief, sets, percent, plan))
    rest = _rest(crowd, links, brief, sets, percent, plan)
    release(crowd, sets)
    roots = components(links.unionByName(rest))
    release(links, rest)
    named = slim.filter("n_shingles > 0").join(roots, F.col("class") == F.col("node"), "left").select("doc_id", "row", "n_shingles", "class", F.coalesce("root", "class").alias("root"))
    return named.unionByName(slim.filter("n_shingles = 0").withColumn("root", F.lit(None).cast("long")))


def near_duplicates(docs: DataFrame, width: int = WIDTH, percent: int = PERCENT) -> DataFrame:
    """doc_id, n_shingles, component_id and kept for each row of docs (doc_id, text).

    Rows are linked when 100 * intersection >= percent * union of their shingle sets. An empty or null
    text is linked with nothing. component_id is the smallest id among the rows that links reach; rows of
    one id are judged each by its own text. Rows without id take part, but name a component only if none
    of its rows has an id: component_id is null then, and the row is kept. Without rows there are none; columns
    beside doc_id and text aren't looked at.
    """
    judged = _judged(docs, width, percent)
    least = judged.filter("root IS NOT NULL").groupBy("root").agg(F.min("doc_id").alias("component_id"))
    out = judged.join(least, "root", "left")
    out = out.withColumn("component_id", F.when(F.col("n_shingles") > 0, F.col("component_id")).otherwise(F.col("doc_id")))
    return out.select("doc_id", "n_shingles", "component_id", F.col("doc_id").eqNullSafe(F.col("component_id")).alias("kept"))


def keep_one(docs: DataFrame, width: int = WIDTH, percent: int = PERCENT) -> DataFrame:
    """docs without all but one row of each group of near-duplicates.

    The row of the smallest id stays, a row with an id before one without; of several texts of that id one, and of equal
    rows one. Rows without shingles all stay. Ids may repeat: rows are judged by id and text. Most rows are neither
    dropped nor repeated: a filter of fixed size (2 MB) over the names of those that are lets the rest pass without a
    shuffle of their texts. Columns pass through.
    """
    judged = durable(_judged(docs, width, percent).filter("root IS NOT NULL").select("doc_id", "row", "root"))
    first = judged.groupBy("root").agg(F.min(F.struct(F.col("doc_id").isNull().alias("none"), "doc_id", "row"))["row"].alias("stays"))
    named = judged.join(first, "root").select("row", (F.col("row") == F.col("stays")).alias("_kept"))
    special = durable(named.groupBy("row").agg(F.count(F.lit(1)).alias("_n"), F.bool_or("_kept").alias("_kept")).filter("_n > 1 OR NOT _kept"))
    release(judged)
    own = docs.withColumn("_row", _row()).withColumn("_place", _place("_row"))
    bits = F.broadcast(durable(_bits(special)))
    byte = F.conv(F.hex(F.substring("bits", F.shiftright(F.pmod("_place", F.lit(32768)), 3).cast("int") + 1, F.lit(1))), 16, 10).cast("int")
    bit = F.pmod(F.floor(byte / F.pow(F.lit(2), F.pmod("_place", F.lit(8)))), F.lit(2)) == 1
    marked = own.join(bits, F.shiftright("_place", 15) == F.col("part"), "left").withColumn("_hit", F.coalesce(bit, F.lit(False))).select(*docs.columns, "_row", "_hit")
    met = marked.filter("_hit").join(special.withColumnRenamed("row", "_name"), F.col("_row") == F.col("_name"), "left")
    often = met.filter("_kept").dropDuplicates(["_row"])
    parts = marked.filter("NOT _hit"), met.filter("_name IS NULL"), often
    return parts[0].select(*docs.columns).unionByName(parts[1].select(*docs.columns)).unionByName(parts[2].select(*docs.columns))
