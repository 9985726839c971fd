"""Token ids in a binary format with direct access: chunks by level, continuation bits, rank directories.

An id is cut into 8-bit chunks, the lowest first. Level 0 holds the first chunk of every id; a
bit beside each chunk says whether the id goes on, and if so its next chunk stands in level 1
at the place given by the number of such bits before it. A directory of those numbers, one for
each 512 bits, makes that count, and so the reading of any id, a matter of a few bytes.

A store is a Parquet table of segments in document order, each a whole binary image (`Segment`):
magic, number of documents and ids, document ids and lengths, then the levels. Spark's own commit
protocol writes it, so that a lost executor leaves no half segment. Segments end between documents;
a very long document makes a long segment. Tasks get about as many bytes of text, whatever the size of the table.

The string of a special token in a text is ordinary text, as the tokenizer's own description has it (`encode_special_tokens`): ids that a
reader acts on, such as an end of text, then come from the writer alone. special_as_text=False gives the library's other way, their ids.

Defined results: a null text counts as empty and has the end id alone; documents with the same
doc_id stand in order of their texts; a null doc_id comes first and stays null; an empty table makes
an empty store; columns beyond doc_id and text are left out, whatever their names.
"""

from __future__ import annotations

import struct
from collections.abc import Iterator

import numpy as np
from tidemark import _tokenizer_assets
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from tidemark.llm.bpe import coder
from tidemark.llm.common import documents, in_workers, parts_for, slices, stored, text_bytes, texts_of

TOKENIZER = _tokenizer_assets.path("byte_bpe_50k.json")
END_ID = 2
#: Fixed values of the format.
MAGIC, BITS, BLOCK, NO_ID = b"TIDC1\0\0\0", 8, 512, -(1 << 63)

SEGMENT_IDS = 1 << 20
_KIND = "part int, segment int, n_docs long, n_ids long, image binary"


class Levels:
    """Directly addressable codes of unsigned integers."""

    def __init__(self, chunks: list[np.ndarray], bitmaps: list[np.ndarray], ranks: list[np.ndarray], size: int):
        self.chunks, self.bitmaps, self.ranks, self.size = chunks, bitmaps, ranks, size

    @classmethod
    def of(cls, values: np.ndarray) -> "Levels":
        rest, chunks, bitmaps, ranks = values.astype(np.uint32, copy=False), [], [], []
        while True:
            chunks.append((rest & 0xFF).astype(np.uint8))
            more = rest >= 1 << BITS
            bits = np.packbits(more)
            counts = np.bitwise_count(np.pad(bits, (0, -len(bits) % (BLOCK // 8)))).reshape(-1, BLOCK // 8).sum(1, dtype=np.uint32)
            bitmaps.append(bits)
            ranks.append(np.concatenate([[0], np.cumsum(counts)[:-1]]).astype("<u4") if len(counts) else np.zeros(0, "<u4"))
            if not more.any():
                return cls(chunks, bitmaps, ranks, len(values))
            rest = rest[more] >> BITS

    def get(self, i: int) -> int:
        """The id at place i, without reading any other."""
        if not 0 <= i < self.size:
            raise IndexError(i)
        value = 0
        for level, (chunk, bits, rank) in enumerate(zip(self.chunks, self.bitmaps, self.ranks)):
            value |= int(chunk[i]) << (BITS * level)
            if not bits[i >> 3] >> (7 - (i & 7)) & 1:
                break
            first = i // BLOCK
            whole = bits[first * BLOCK // 8 : i >> 3]
            i = int(rank[first]) + int(np.bitwise_count(whole).sum()) + (int(bits[i >> 3]) >> (8 - (i & 7))).bit_count()
        return value

    def all(self) -> np.ndarray:
        above = None
        for chunk, bits in zip(reversed(self.chunks), reversed(self.bitmaps)):
            values = chunk.astype(np.uint32)
            if above is not None:
                values[np.unpackbits(bits, count=len(chunk)).view(bool)] |= above << BITS
            above = values
        return above

    def write(self) -> bytes:
        out = [struct.pack("<IQ", len(self.chunks), self.size)]
        for chunk, bits, rank in zip(self.chunks, self.bitmaps, self.ranks):
            out += [struct.pack("<Q", len(chunk)), chunk.tobytes(), bits.tobytes(), rank.tobytes()]
        return b"".join(out)

    @classmethod
    def read(cls, image: bytes, at: int = 0) -> "Levels":
        levels, size = struct.unpack_from("<IQ", image, at)
        at += 12
        chunks, bitmaps, ranks = [], [], []
        for _ in range(levels):
            (n,) = struct.unpack_from("<Q", image, at)
            at += 8
            for into, kind, count in ((chunks, "u1", n), (bitmaps, "u1", -(-n // 8)), (ranks, "<u4", -(-n // BLOCK))):
                into.append(np.frombuffer(image, kind, count, at))
                at += count * np.dtype(kind).itemsize
        return cls(chunks, bitmaps, ranks, size)


class Segment:
    def __init__(self, doc_ids: np.ndarray, lengths: np.ndarray, levels: Levels):
        self.doc_ids, self.lengths, self.levels = doc_ids, lengths, levels

    def write(self) -> bytes:
        head = MAGIC + struct.pack("<QQ", len(self.doc_ids), self.levels.size)
        return head + self.doc_ids.astype("<i8").tobytes() + self.lengths.astype("<u4").tobytes() + self.levels.write()

    @classmethod
    def read(cls, image: bytes) -> "Segment":
        if image[:8] != MAGIC:
            raise ValueError("not a segment")
        docs, ids = struct.unpack_from("<QQ", image, 8)
        segment = cls(np.frombuffer(image, "<i8", docs, 24), np.frombuffer(image, "<u4", docs, 24 + 8 * docs), Levels.read(image, 24 + 12 * docs))
        if segment.levels.size != ids or int(segment.lengths.sum()) != ids:
            raise ValueError("a damaged segment")
        return segment


def write_store(df: DataFrame, definition: str, end_id: int | None = END_ID, segment_ids: int = SEGMENT_IDS, special_as_text: bool = True) -> DataFrame:
    """Encodes `text` and writes the segments in ascending doc_id order; returns the store as read back.

    One range shuffle of the texts puts documents in order; each task then writes its own segments,
    so the order over tasks is that of their numbers.
    """
    spark = df.sparkSession
    sent = spark.sparkContext.broadcast(definition)  # one vocabulary: a few MB at any input size
    ordered = df.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    ordered = ordered.repartitionByRange(parts_for(spark, text_bytes(df)), F.col("doc_id").asc_nulls_first())
    ordered = ordered.sortWithinPartitions(F.col("doc_id").asc_nulls_first(), "text")
    tail = b"" if end_id is None else np.asarray([end_id], "<u4").tobytes()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        code, part, number = coder(sent.value, 500_000, special_as_text), TaskContext.get().partitionId(), 0
        docs, coded, held = [], [], 0

        def close() -> pa.RecordBatch:
            ids = np.frombuffer(b"".join(coded), "<u4")
            image = Segment(np.asarray(docs, np.int64), np.asarray([len(c) // 4 for c in coded], np.uint32), Levels.of(ids)).write()
            return pa.RecordBatch.from_pydict({
                "part": pa.array([part], pa.int32()), "segment": pa.array([number], pa.int32()), "n_docs": pa.array([len(docs)], pa.int64()),
                "n_ids": pa.array([len(ids)], pa.int64()), "image": pa.array([image], pa.binary()),
            })

        for batch in slices(batches, "text"):
            for doc, text in zip(batch.column(0).to_pylist(), texts_of(batch)):
                ids = code.ids(text) + tail
                docs.append(NO_ID if doc is None else doc)
                coded.append(ids)
                held += len(ids) // 4
                if held >= segment_ids:
                    yield close()
                    docs, coded, held, number = [], [], 0, number + 1
        if docs:
            yield close()

    return stored(in_workers(ordered, run, _KIND), "token-store")


def with_starts(store: DataFrame) -> DataFrame:
    """Adds `start`, the number of ids before the segment. The window over all tasks has one row for each task."""
    parts = store.groupBy("part").agg(F.sum("n_ids").alias("n"))
    before = Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)
    parts = parts.select("part", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("part_start"))
    inside = Window.partitionBy("part").orderBy("segment").rowsBetween(Window.unboundedPreceding, -1)
    keys = store.select("part", "segment", "n_ids").join(parts, "part")
    keys = keys.select("part", "segment", (F.col("part_start") + F.coalesce(F.sum("n_ids").over(inside), F.lit(0))).alias("start"))
    return store.join(keys, ["part", "segment"])


def read_documents(store: DataFrame) -> DataFrame:
    """One row for each stored document: doc_id, start, n_tokens, ids (little-endian unsigned 32-bit integers)."""

    def run(batches):
        for batch in slices(batches, "image", 1 << 22):
            for start, image in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
                segment = Segment.read(image)
                ids = segment.levels.all().astype("<u4", copy=False)
                ends = np.cumsum(segment.lengths, dtype=np.int64)
                starts = ends - segment.lengths
                raw, rows = ids.tobytes(), len(ends)
                yield pa.RecordBatch.from_pydict({
                    "doc_id": pa.array(segment.doc_ids, pa.int64(), mask=segment.doc_ids == NO_ID), "start": pa.array(starts + start, pa.int64()),
                    "n_tokens": pa.array(segment.lengths.astype(np.int64)), "ids": pa.array([raw[4 * starts[i] : 4 * ends[i]] for i in range(rows)], pa.binary()),
                })

    return in_workers(with_starts(store).select("start", "image"), run, "doc_id long, start long, n_tokens long, ids binary")


def tokens_at(store: DataFrame, places: DataFrame) -> DataFrame:
    """The id at each `place` (long, from 0 over the whole store): (place, token), places outside give no row.

    Segments and places meet on a grid of SEGMENT_IDS places, an equality join; each answer reads a few bytes of its segment.
    """
    spans = with_starts(store).withColumn("cell", F.explode(F.sequence(F.floor(F.col("start") / SEGMENT_IDS), F.floor((F.col("start") + F.col("n_ids") - 1) / SEGMENT_IDS))))
    asked = places.select(F.col("place").cast("long").alias("place")).withColumn("cell", F.floor(F.col("place") / SEGMENT_IDS))
    # Places of one segment come together first, so that its image is sent once.
    met = spans.select("part", "segment", "start", "n_ids", "cell").join(asked, "cell").where("place >= start and place < start + n_ids")
    met = met.groupBy("part", "segment", "start").agg(F.collect_list("place").alias("places")).join(store.select("part", "segment", "image"), ["part", "segment"])

    def run(batches):
        for batch in slices(batches, "image", 1 << 22):
            for row in batch.to_pylist():
                levels = Segment.read(row["image"]).levels
                yield pa.RecordBatch.from_pydict({"place": pa.array(row["places"], pa.int64()), "token": pa.array([levels.get(p - row["start"]) for p in row["places"]], pa.int64())})

    return in_workers(met.select("start", "places", "image"), run, "place long, token long")


def op2_token_store(spark: SparkSession, sf_dir: str, tokenizer: str = TOKENIZER) -> DataFrame:
    """Every whole text encoded, written with an end id in doc_id order, and read back document by document."""
    with open(tokenizer) as f:
        store = write_store(documents(spark, sf_dir, "doc_id", "text"), f.read())
    return read_documents(store).select("doc_id", "start", "n_tokens", F.crc32("ids").alias("ids_crc32"))
