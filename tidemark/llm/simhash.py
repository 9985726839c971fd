"""SimHash near-duplicates with tables of distances to reference fingerprints.

Fingerprints that differ in at most r bits differ by at most r in their distance to any reference. So a table is made once that
has, beside each distinct fingerprint, its distances to REFERENCES fixed ones; a pair is discarded as soon as one of these coordinates
differs by more than r, and only what is left is compared bit by bit. All pairs are never formed: cut the 64 bits
into r + 1 blocks, and what is outside a block into r + 1 parts; linked fingerprints agree on a block and on one of its
parts. Those bits are the key under which rows of the table meet.

A key that more than MOST fingerprints share is not compared: its rows pass through and meet again under r + 1 longer keys, each with one part
of the bits that were free. Linked fingerprints agree on one of these, too, so none is lost; and as the
free bits run out, no group can stay large, whatever the data. A worker never holds more than MOST rows and a batch.

Each distinct fingerprint is one row from here on: copies cost nothing. Inside a key links join in a forest, so a
group of m sends m - 1 edges on, not m * m. Components come from alternating star steps, each written to
the shared folder, where the step before it is then deleted.

Defined results: a null text counts as empty; texts without words have fingerprint zero and are linked with each
other; texts of fewer words than a shingle hash their whole word sequence; repeated rows share a component; a null doc_id
keeps its fingerprint and has the component of its group, null if the group has no other id; an empty table gives no rows; other columns pass
through, but for those named like an output, which are replaced. Texts of any length are read whole, their bits counted in parts.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tidemark.llm.common import REST, documents, in_workers, packed, parts_for, schema_plus, schema_with, slices, stored, texts_of, unpacked, with_column

SHINGLE, RADIUS, SEED, REFERENCES = 3, 2, 42, 24
#: Fingerprints that are compared under one key; more of them are told apart by longer keys.
MOST = 4096

_LOWER = bytes(b + 32 if 65 <= b <= 90 else b for b in range(256))


def references(n: int = REFERENCES) -> np.ndarray:
    """Reference fingerprints, fixed by their number."""
    return np.array([xxhash.xxh64_intdigest(f"reference {i}", SEED) for i in range(n)], np.uint64)


def fingerprint(text: str, size: int = SHINGLE) -> int:
    """Bit by bit, whether more than half of the shingles' hashes have it set."""
    words = text.encode("utf-8", "surrogatepass").translate(_LOWER).split()
    if not words:
        return 0
    whole = b" ".join(words)
    if len(words) <= size:
        hashes = [xxhash.xxh64_intdigest(whole, SEED)]
    else:
        ends = np.cumsum(np.fromiter(map(len, words), np.int64, len(words)) + 1)
        starts = np.concatenate([[0], ends[:-size]]).tolist()
        digest = xxhash.xxh64_intdigest
        hashes = [digest(whole[a:b], SEED) for a, b in zip(starts, (ends[size - 1 :] - 1).tolist())]
    raw = np.array(hashes, ">u8").view(np.uint8).reshape(-1, 8)
    counts = np.zeros(64, np.int64)
    for i in range(0, len(raw), 4096):  # a very long text is counted in parts
        counts += np.unpackbits(raw[i : i + 4096], axis=1).sum(0, dtype=np.int64)
    return int.from_bytes(np.packbits(2 * counts > len(raw)).tobytes(), "big")


def fingerprints(df: DataFrame, text: str = "text", out: str = "fp") -> DataFrame:
    """Adds `out`, the fingerprint as a long with the same 64 bits, in place of the text."""
    shape = schema_with(df, out, "long", drop=text)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches, text):
            made = np.array([fingerprint(t) for t in texts_of(batch, text)], np.uint64).view(np.int64)
            yield with_column(batch, out, pa.array(made)).select(shape.names)

    return in_workers(df, run, shape)


def _split(bits: list[int], parts: int) -> list[list[int]]:
    return [bits[len(bits) * i // parts : len(bits) * (i + 1) // parts] for i in range(parts)]


def masks(radius: int = RADIUS, depth: int = 1) -> list[int]:
    """The bits of each key: one block, and one part of all other bits, `depth` times. Linked fingerprints agree on one of these masks at least.

    Those of one more level that come from mask t are at (radius + 1) * t and the radius places after it.
    """
    bits = list(range(64))
    out = [sum(1 << b for b in block) for block in _split(bits, radius + 1)]
    for _ in range(depth):
        out = [m | sum(1 << b for b in part) for m in out for part in _split([b for b in bits if not m >> b & 1], radius + 1)]
    return out


def pivot_table(nodes: DataFrame) -> DataFrame:
    """nodes (fp, ...) with `pivots`: the distances to each reference, a byte each."""
    shape = schema_plus(nodes.schema, {"pivots": "binary"})

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        refs = references()
        for batch in batches:
            values = batch.column(batch.schema.get_field_index("fp")).to_numpy(zero_copy_only=False).view(np.uint64)
            raw = table_rows(values, refs).astype(np.uint8).tobytes()
            yield with_column(batch, "pivots", pa.array([raw[i : i + len(refs)] for i in range(0, len(raw), len(refs))], pa.binary()))

    return in_workers(nodes, run, shape)


def table_rows(values: np.ndarray, refs: np.ndarray) -> np.ndarray:
    """Distances of each fingerprint to each reference."""
    return np.bitwise_count(values[:, None] ^ refs[None, :])


def _near(values: np.ndarray, rows: np.ndarray, i: np.ndarray, j: np.ndarray, radius: int) -> np.ndarray:
    """Which pairs (i, j) are linked: coordinates first, bits for those that are left."""
    left = np.arange(len(i))
    for c in range(0, rows.shape[1], 8):
        gap = np.abs(rows[i[left], c : c + 8].astype(np.int8) - rows[j[left], c : c + 8].astype(np.int8)).max(1)
        left = left[gap <= radius]
    return left[np.bitwise_count(values[i[left]] ^ values[j[left]]) <= radius]


class _Forest:
    def __init__(self, n: int):
        self.up = list(range(n))

    def root(self, i: int) -> int:
        while self.up[i] != i:
            self.up[i] = self.up[self.up[i]]
            i = self.up[i]
        return i

    def join(self, i: int, j: int) -> bool:
        a, b = self.root(i), self.root(j)
        if a != b:
            self.up[max(a, b)] = min(a, b)
        return a != b


def _group_links(values: np.ndarray, rows: np.ndarray, radius: int, tile: int = 1024) -> list[tuple[int, int]]:
    """A forest of the links among fingerprints of one key, compared tile by tile in bounded memory."""
    forest, out = _Forest(len(values)), []
    for a in range(0, len(values), tile):
        for b in range(a, len(values), tile):
            x, y = np.arange(a, min(a + tile, len(values))), np.arange(b, min(b + tile, len(values)))
            # One coordinate at a time over the whole tile, then bits for what is left.
            open_ = np.abs(rows[x, None, 0].astype(np.int8) - rows[None, y, 0].astype(np.int8)) <= radius
            i, j = np.nonzero(open_)
            i, j = x[i], y[j]
            keep = i < j
            i, j = i[keep], j[keep]
            for k in _near(values, rows, i, j, radius).tolist():
                if forest.join(int(i[k]), int(j[k])):
                    out.append((int(i[k]), int(j[k])))
    return out


def _bits(mask: int) -> int:
    """A mask as a signed 64-bit number."""
    return mask - (1 << 64) if mask >> 63 else mask


def _small_links(starts: np.ndarray, ends: np.ndarray, n: int, values: np.ndarray, rows: np.ndarray, radius: int) -> tuple[np.ndarray, np.ndarray]:
    """All links inside many small groups at once."""
    inside = np.zeros(n, np.int64)  # rows that follow in the same group
    for s, e in zip(starts, ends):
        inside[s:e] = np.arange(e - s - 1, -1, -1)
    a, b = [np.zeros(0, np.int64)], [np.zeros(0, np.int64)]
    for gap in range(1, int(inside.max(initial=0)) + 1):
        i = np.flatnonzero(inside >= gap)
        k = i[_near(values, rows, i, i + gap, radius)]
        a.append(k)
        b.append(k + gap)
    return np.concatenate(a), np.concatenate(b)


_MET = "a long, b long, table int, fp long, node long, pivots binary"


def _compare(batches: Iterator[pa.RecordBatch], radius: int, most: int) -> Iterator[pa.RecordBatch]:
    """Rows (table, key, fp, node, pivots) in order of table and key: links (a, b) of groups, rows of groups of more than `most` as they are."""
    held, hot = None, None

    def emit(a=(), b=(), passed=None) -> pa.RecordBatch:
        n = len(passed[0]) if passed else 0
        nulls, none = pa.nulls(n, pa.int64()), pa.nulls(len(a), pa.int64())
        whole = lambda x, kind: pa.array(np.asarray(x), kind)
        return pa.RecordBatch.from_arrays(
            [
                pa.concat_arrays([whole(a, pa.int64()), nulls]), pa.concat_arrays([whole(b, pa.int64()), nulls]),
                pa.concat_arrays([pa.nulls(len(a), pa.int32()), whole(passed[0] if n else [], pa.int32())]), pa.concat_arrays([none, whole(passed[2] if n else [], pa.int64())]),
                pa.concat_arrays([none, whole(passed[3] if n else [], pa.int64())]), pa.concat_arrays([pa.nulls(len(a), pa.binary()), pa.array([r.tobytes() for r in passed[4]] if n else [], pa.binary())]),
            ],
            names=[c.split()[0] for c in _MET.split(", ")],
        )

    def work(part) -> Iterator[pa.RecordBatch]:
        table, key, fp, node, rows = part
        values = fp.view(np.uint64)
        edge = np.flatnonzero((table[1:] != table[:-1]) | (key[1:] != key[:-1])) + 1
        starts, ends = np.concatenate([[0], edge]), np.concatenate([edge, [len(key)]])
        size = ends - starts
        few = (size > 1) & (size <= 16)
        a, b = _small_links(starts[few], ends[few], len(key), values, rows, radius)
        if len(a):
            yield emit(node[a], node[b])
        for s, e in zip(starts[size > 16], ends[size > 16]):
            if e - s > most:
                yield emit(passed=[c[s:e] for c in part])
            elif found := _group_links(values[s:e], rows[s:e], radius):
                a, b = (node[s:e][np.array(x)] for x in zip(*found))
                yield emit(a, b)

    for batch in batches:
        for at in range(0, batch.num_rows, max(most, 4096)):
            piece = batch.slice(at, max(most, 4096))
            columns = [piece.column(i).to_numpy(zero_copy_only=False) for i in range(4)]
            columns.append(np.frombuffer(b"".join(piece.column(4).to_pylist()), np.uint8).reshape(piece.num_rows, -1))
            if hot is not None:  # a large group goes on
                own = (columns[0] == hot[0]) & (columns[1] == hot[1])
                n = len(own) if own.all() else int(np.argmin(own))
                if n:
                    yield emit(passed=[c[:n] for c in columns])
                    columns = [c[n:] for c in columns]
                if not len(columns[0]):
                    continue
                hot = None
            if held is not None:
                columns = [np.concatenate([h, c]) for h, c in zip(held, columns)]
            # The last group may go on in the next piece.
            other = np.flatnonzero((columns[0] != columns[0][-1]) | (columns[1] != columns[1][-1]))
            cut = int(other[-1]) + 1 if len(other) else 0
            if cut:
                yield from work([c[:cut] for c in columns])
            held = [c[cut:] for c in columns]
            if len(held[0]) > most:
                hot = (held[0][0], held[1][0])
                yield emit(passed=held)
                held = None
    if held is not None:
        yield from work(held)


def links(nodes: DataFrame, radius: int = RADIUS, most: int = MOST) -> tuple[DataFrame, list[str]]:
    """((a, b): links between distinct fingerprints of (fp, node), as nodes, that connect what all links would; the tables it is read from)."""
    from tidemark.llm import common

    before = len(common.written)
    rows = stored(pivot_table(nodes.select("fp", "node")), "pivots").withColumn("table", F.lit(0))
    found, depth = None, 1
    while True:
        every = F.array(*[F.lit(_bits(m)) for m in masks(radius, depth)])
        # The first level has a key for each mask; each further one r + 1 for the mask of the level before.
        own = F.sequence(F.lit(0), F.size(every) - 1) if depth == 1 else F.sequence(F.col("table") * (radius + 1), F.col("table") * (radius + 1) + radius)
        keyed = rows.select(F.explode(F.transform(own, lambda t: t.cast("int"))).alias("table"), "fp", "node", "pivots")
        keyed = keyed.select("table", F.col("fp").bitwiseAND(F.element_at(every, F.col("table") + 1)).alias("key"), "fp", "node", "pivots")
        spread = keyed.repartition(parts_for(nodes.sparkSession, rows.count() * 9 * 60), "table", "key").sortWithinPartitions("table", "key", "fp")
        met = stored(in_workers(spread, lambda b: _compare(b, radius, most), _MET), "met")
        one = met.where("a is not null").select("a", "b")
        found = one if found is None else found.unionByName(one)
        rows = met.where("a is null").select("fp", "node", "pivots", "table")
        if rows.isEmpty():
            return found, common.written[before:]
        depth += 1


def components(edges: DataFrame, most: int = 60) -> DataFrame:
    """(node, root): the smallest node reachable, for nodes with edges, by alternating large and small star steps.

    Edges point from a node to a smaller one. A large star gives each node's larger neighbours its smallest
    neighbour; a small star does so for the smaller ones. Both keep components; a fixed point is a star around each smallest node. Counts of
    neighbours are reduced before the shuffle; what joins back is each node's minimum.
    """
    from tidemark.llm import common

    spark = edges.sparkSession
    now = stored(edges.select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).where("u <> v").distinct(), "links")
    before = None
    for _ in range(most):
        path = common.written[-1]
        both = now.unionByName(now.select(F.col("v").alias("u"), F.col("u").alias("v")))
        lowest = both.groupBy("u").agg(F.min("v").alias("m"))
        large = both.join(lowest, "u").where("v > u").select(F.col("v").alias("u"), F.least("u", "m").alias("v")).distinct()
        lowest = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(lowest, "u").where("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v")).unionByName(lowest.select("u", F.col("m").alias("v")))
        now = stored(small.where("u <> v").distinct(), "links")
        common.remove(spark, [path])
        state = now.agg(F.count("*"), F.sum(F.hash("u", "v").cast("long"))).first()
        if state == before:
            return now.select(F.col("u").alias("node"), F.col("v").alias("root"))
        before = state
    raise RuntimeError("components did not settle")


_GHOST = -(1 << 62)


def near_duplicates(df: DataFrame, radius: int = RADIUS, group: str | None = None) -> DataFrame:
    """df (doc_id, text, ...) without its text, with fp and component_id, the smallest doc_id reachable over links. group: a name for a column that is equal for rows of one component."""
    from tidemark.llm import common

    spark, own = df.sparkSession, ("doc_id", "fp", "component_id", group)
    others = [F.col(f"`{c}`") for c in df.columns if c not in (*own, "text")]
    rows = df.select(F.col("doc_id").cast("long").alias("doc_id"), "text", F.struct(*others, F.lit(0).alias("_")).alias("row"))
    prints = stored(fingerprints(rows), "fingerprints")
    distinct = prints.where("doc_id is not null").groupBy("fp").agg(F.min("doc_id").alias("node"))
    # Documents without an id stand in their group, under no id of their own.
    lone = prints.where("doc_id is null").select("fp").distinct().join(distinct, "fp", "left_anti")
    nodes = stored(distinct.unionByName(lone.select("fp", (F.lit(_GHOST) - F.abs(F.xxhash64("fp") % (1 << 60))).alias("node"))), "nodes")
    edges, used = links(nodes, radius)
    joined = components(edges)
    used.append(common.written[-1])
    # The smallest real id of each component: ghosts may only pass links on.
    whole = joined.unionByName(joined.select(F.col("root").alias("node"), "root").distinct())
    real = whole.where(F.col("node") > _GHOST).groupBy("root").agg(F.min("node").alias("component_id"))
    named = nodes.join(whole.join(real, "root", "left").select("node", "root", "component_id", F.lit(True).alias("linked")), "node", "left")
    named = named.select("fp", F.coalesce("root", "node").alias("root"), F.when(F.col("linked"), F.col("component_id")).when(F.col("node") > _GHOST, F.col("node")).alias("component_id"))
    named = stored(named, "components")
    common.remove(spark, used)
    # Copies of a frequent text share one fingerprint: the join's hot keys are left to adaptive splitting.
    out = prints.join(named, "fp").select("doc_id", *[F.col(f"row.`{c}`") for c in df.columns if c not in (*own, "text")], "fp", "component_id", *([F.col("root").alias(group)] if group else []))
    return out


def op6_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Fingerprint and component of every document."""
    found = near_duplicates(documents(spark, sf_dir, "doc_id", "text"))
    return found.select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")


def pipeline_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each component stays: that with the smallest id (null after all), of rows of one id that with the least hash of its text, of equal rows one.

    A row is known by its id and text, so that rows of one id with different texts are judged apart.
    """
    text = F.coalesce("text", F.lit(""))
    found = near_duplicates(docs.select("doc_id", text.alias("text"), F.xxhash64(text).alias("h")), group="g")
    rows = found.groupBy("doc_id", "h").agg(F.count("*").alias("n"), F.min("g").alias("g"))
    first = rows.groupBy("g").agg(F.min(F.struct(F.col("doc_id").isNull().alias("none"), F.col("doc_id").alias("doc_id"), F.col("h").alias("h"))).alias("first"))
    # Rows and first rows meet by id and text, not by group: a large group is spread.
    first = first.select(F.col("first.doc_id").alias("k_doc"), F.col("first.h").alias("k_h"), F.lit(True).alias("first"))
    judged = rows.join(first, F.col("doc_id").eqNullSafe(F.col("k_doc")) & (F.col("h") == F.col("k_h")), "left")
    judged = judged.select(F.col("doc_id").alias("k_doc"), F.col("h").alias("k_h"), F.coalesce("first", F.lit(False)).alias("stays"), "n")
    out = stored(judged.where("not stays or n > 1"), "near-copies")
    key = F.col("doc_id").eqNullSafe(F.col("k_doc")) & (F.xxhash64(text) == F.col("k_h"))
    bare = packed(docs, "doc_id", "text")
    gone = unpacked(bare.join(out, key, "left_anti"), docs, "doc_id", "text")
    more = out.where("stays")
    if more.isEmpty():
        return gone
    # Equal rows of a document that stays: one of each. Only these few rows move.
    again = bare.join(more.select("k_doc", "k_h"), key, "left_semi").withColumn("_h", F.xxhash64(text))
    one = again.groupBy(F.col("doc_id").alias("_d"), "_h").agg(F.first(F.struct("doc_id", "text", REST)).alias("_row")).select("_row.*")
    return gone.unionByName(unpacked(one, docs, "doc_id", "text"))
