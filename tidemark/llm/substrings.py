"""Exact substring dedup with anchors on fixed blocks.

Every document is cut into blocks of BLOCK words that do not overlap; these are the index. Every window of BLOCK
words of every document is a probe. A repeat of WINDOW = 2 * BLOCK words holds a whole block of
either document, so on both sides it holds a probe that meets a block of the other: an anchor. Anchors are found by short
rolling digests, which propose and decide nothing: equal words always meet, a chance meeting only costs work. Around anchors
each window of WINDOW words gets a 128-bit BLAKE2 digest of its words as they stand, by which it is compared and the smallest
document that has it is found; runs of windows that a smaller document has too are the maximal repeats, and their words go.

How it moves: probes and blocks meet by digest in one exchange, windows around anchors in a second. Both go as packed
arrays, a row for each flush and part: about 6 bytes a word for the first. What a flush can decide
itself it does: a digest that several of its documents share goes out once, so that a passage in a third of all documents costs
each flush one entry. No pair of documents is ever formed. Texts move once, by document; both joins reuse that exchange.
The number of parts follows from the bytes of all texts. What a part holds is compared in SLICE_BYTES of text at a time, whatever its
size: where a part is larger, its rows are cut by digest and sorted in the JVM first. Texts of any length are read in chunks.

Defined results: a null text has no words; documents with the same doc_id are not smaller than each
other; repeated rows get equal results; a null doc_id comes after all others (so do ids from 2 ** 62 on, which are equals among themselves);
texts shorter than a window stay whole; an empty table gives no rows; other columns pass through whatever their names, but for
those named like an output, which are replaced.
"""

from __future__ import annotations

import hashlib
import re
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tidemark.llm.common import REST, documents, in_workers, packed, schema_plus, shuffle_partitions, slices, texts_of, unpacked

BLOCK, WINDOW, LAST = 25, 50, 1 << 62
#: Words (or windows) that a worker holds before it sends them; more where there are very many parts, so that rows keep some size.
FLUSH, FLUSH_MOST = 1 << 18, 1 << 23
#: Bytes of text in a part of the exchanges, and in what of a part is compared at once.
PART_BYTES, SLICE_BYTES = 512 << 20, 16 << 20
_CHUNK = 1 << 20
#: Odd multipliers for the rolling digests.
_BYTE, _WORD = 0x9E3779B97F4A7C15, 0xD6E8FEB86659FD93
_LONG_WORD = 1 << 16

_powers: dict[int, np.ndarray] = {}


def _power(base: int, n: int) -> np.ndarray:
    """base ** 0 ... base ** (n - 1), modulo 2 ** 64."""
    have = _powers.get(base)
    if have is None or len(have) < n:
        size = 1 << max(16, (n - 1).bit_length())
        have = np.ones(size, np.uint64)
        have[1:] = base
        have = np.multiply.accumulate(have)
        if size <= FLUSH << 1:
            _powers[base] = have
    return have[:n]


def _inverse(odd: int) -> int:
    return pow(odd, -1, 1 << 64)


def _mix(h: np.ndarray) -> np.ndarray:
    h = h ^ (h >> np.uint64(31))
    h = h * np.uint64(0x7FB5D329728EA185)
    h = h ^ (h >> np.uint64(27))
    h = h * np.uint64(0x81DADEF4BC2DD44D)
    return h ^ (h >> np.uint64(33))


def word_digests(words: list[bytes]) -> np.ndarray:
    """A short digest of each word, from prefix sums over the bytes of all of them. For proposals only."""
    out = []
    for at in range(0, len(words), 1 << 16):
        part = [w if len(w) < _LONG_WORD else b"\0" + xxhash.xxh128_digest(w).hex().encode() for w in words[at : at + (1 << 16)]]
        while part:
            # Bounded bytes at a time, whatever the words' lengths.
            ends = np.cumsum(np.fromiter(map(len, part), np.int64, len(part)) + 1)
            n = max(1, int(np.searchsorted(ends, 1 << 18, "right")))
            raw = np.frombuffer(b" ".join(part[:n]), np.uint8)
            stops = ends[:n] - 1
            starts = np.concatenate([[0], ends[: n - 1]])
            sums = np.concatenate([np.zeros(1, np.uint64), np.cumsum((raw.astype(np.uint64) + np.uint64(1)) * _power(_BYTE, len(raw)), dtype=np.uint64)])
            out.append(_mix((sums[stops] - sums[starts]) * _power(_inverse(_BYTE), len(raw))[starts]))
            part = part[n:]
    return np.concatenate(out) if out else np.zeros(0, np.uint64)


def proposals(words: np.ndarray, size: int = BLOCK) -> np.ndarray:
    """A short rolling digest of each run of `size` words (one for each start, over the whole array). For proposals only."""
    n = len(words) - size + 1
    if n <= 0:
        return np.zeros(0, np.uint64)
    sums = np.concatenate([np.zeros(1, np.uint64), np.cumsum(words * _power(_WORD, len(words)), dtype=np.uint64)])
    return _mix((sums[size:] - sums[:-size]) * _power(_inverse(_WORD), n))


_SPACES = re.compile(rb"[\x20\x09-\x0D]+")


def chunks(raw: bytes) -> Iterator[bytes]:
    """raw in pieces of about _CHUNK bytes that end between words."""
    at = 0
    while at < len(raw):
        end = at + _CHUNK
        if end < len(raw):
            m = _SPACES.search(raw, end)
            end = m.end() if m else len(raw)
        yield raw[at:end]
        at = end


def word_lists(raw: bytes, size: int) -> Iterator[tuple[int, list[bytes]]]:
    """(place of the first word, words) of pieces of a text that overlap by size - 1 words: each run of `size` words is whole in one of them."""
    at, tail = 0, []
    for piece in chunks(raw):
        words = tail + piece.split()
        yield at, words
        tail = words[max(0, len(words) - size + 1) :] if size > 1 else []
        at += len(words) - len(tail)


class _Flush:
    """Entries of documents' pieces: what a worker holds before it sends them."""

    def __init__(self):
        self.ids, self.tags, self.firsts, self.counts, self.parts, self.held = [], [], [], [], [], 0

    def add(self, id_: int, tag: int, first: int, count: int, part, held: int) -> None:
        self.ids.append(id_)
        self.tags.append(tag)
        self.firsts.append(first)
        self.counts.append(count)
        self.parts.append(part)
        self.held += held

    def layout(self):
        """(ids, tags) by piece, (piece, place in the document, place in the piece) by word."""
        counts, firsts = np.asarray(self.counts, np.int64), np.asarray(self.firsts, np.int64)
        piece = np.repeat(np.arange(len(counts)), counts)
        inside = np.arange(len(piece)) - np.repeat(np.cumsum(counts) - counts, counts)
        return np.asarray(self.ids, np.int64), np.asarray(self.tags, np.int64), counts, piece, inside + np.repeat(firsts, counts), inside


# A packed row: entries of one part in order of document and place. `slice` cuts a part by digest.

_ROW = "part int, slice int, keys binary, docs binary, places binary, wide binary, marks binary, known binary"
SHORT, LONG = np.dtype("<u4"), np.dtype([("a", "<u8"), ("b", "<u8")])


def _first(keys: np.ndarray) -> np.ndarray:
    """Bits of a key that tell slices apart."""
    return keys["a"].astype(np.uint32) if keys.dtype == LONG else keys


def _order(keys: np.ndarray) -> np.ndarray:
    return np.lexsort((keys["b"], keys["a"])) if keys.dtype == LONG else np.argsort(keys, kind="stable")


def _starts(ordered: np.ndarray) -> np.ndarray:
    """Where groups of equal keys start."""
    return np.concatenate([[0], np.flatnonzero(ordered[1:] != ordered[:-1]) + 1])


def _pack_docs(ids: np.ndarray, tags: np.ndarray, counts: np.ndarray) -> bytes:
    gaps = np.diff(ids, prepend=np.int64(0))
    planes = lambda a: np.ascontiguousarray(a).view(np.uint8).reshape(len(a), -1).T.tobytes()
    return zlib.compress(planes(gaps.astype("<i8")) + planes(tags.astype("<i4")) + planes(counts.astype("<u4")), 1)


def _unpack_docs(raw: bytes) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    b = np.frombuffer(zlib.decompress(raw), np.uint8)
    n = len(b) // 16
    plane = lambda at, width, kind: np.ascontiguousarray(b[at * n : (at + width) * n].reshape(width, n).T).view(kind).ravel()
    return np.cumsum(plane(0, 8, "<i8")), plane(8, 4, "<i4"), plane(12, 4, "<u4")


def _pack(group: np.ndarray, keys: np.ndarray, ids: np.ndarray, tags: np.ndarray, place: np.ndarray, marks: np.ndarray) -> dict[int, list[bytes]]:
    """{group: packed columns}; entries of a document follow each other, their places rise."""
    order = np.argsort(group, kind="stable")
    group, keys, ids, tags, place, marks = group[order], keys[order], ids[order], tags[order], place[order], marks[order]
    edges = np.flatnonzero(np.diff(group)) + 1
    turn = np.concatenate([[True], (np.diff(ids) != 0) | (np.diff(tags) != 0) | (np.diff(place) < 0)])
    out = {}
    for a, b in zip([0, *edges.tolist()], [*edges.tolist(), len(group)]):
        first = np.flatnonzero(turn[a:b])
        if not len(first) or first[0]:
            first = np.concatenate([[0], first])
        p = place[a:b]
        gap = np.diff(p, prepend=0)
        gap[first] = p[first]
        wide = gap >= 255
        small = np.where(wide, 255, gap).astype(np.uint8)
        out[int(group[a])] = [
            keys[a:b].tobytes(), _pack_docs(ids[a:b][first], tags[a:b][first], np.diff(np.concatenate([first, [b - a]]))), small.tobytes(), gap[wide].astype("<u4").tobytes(),
            np.packbits(marks[a:b].astype(np.uint8)[:, None] >> np.arange(2, dtype=np.uint8)[None, :] & 1, axis=0).T.tobytes(),
        ]
    return out


def _unpack(row: dict, kind: np.dtype):
    """(keys, ids, tags, places, marks) of a packed row."""
    keys = np.frombuffer(row["keys"], kind)
    ids, tags, counts = _unpack_docs(row["docs"])
    gap = np.frombuffer(row["places"], np.uint8).astype(np.int64)
    gap[gap == 255] = np.frombuffer(row["wide"], "<u4")
    first = np.cumsum(counts, dtype=np.int64) - counts
    total = np.cumsum(gap)
    place = total - np.repeat(total[first] - gap[first], counts)
    bits = np.frombuffer(row["marks"], np.uint8).reshape(2, -1)
    marks = np.unpackbits(bits, axis=1, count=len(keys))
    return keys, np.repeat(ids, counts), np.repeat(tags, counts), place.astype(np.int32), marks[0] | marks[1] << 1


_SPAN = np.dtype([("id", "<i8"), ("tag", "<i4"), ("lo", "<i4"), ("hi", "<i4")])
_SPANS = "id long, tag int, lo int, hi int"


def _runs(ids: np.ndarray, tags: np.ndarray, place: np.ndarray) -> np.ndarray:
    """Places of one document that follow each other as one span each; the input is in order."""
    edge = np.flatnonzero(np.concatenate([[True], (np.diff(ids) != 0) | (np.diff(tags) != 0) | (np.diff(place) > 1) | (np.diff(place) < 0)])) if len(ids) else np.zeros(0, np.int64)
    out = np.empty(len(edge), _SPAN)
    out["id"], out["tag"], out["lo"] = ids[edge], tags[edge], place[edge]
    out["hi"] = place[np.concatenate([edge[1:], [len(ids)]]) - 1] if len(edge) else 0
    return out


def _batch(rows: list[tuple]) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(c, pa.int32() if i < 2 else pa.binary()) for i, c in enumerate(zip(*rows))], names=[c.split()[0] for c in _ROW.split(", ")])


def _send(made: dict[int, list[bytes]], known: np.ndarray, turn: int, parts: int) -> pa.RecordBatch | None:
    """Packed entries by part, and spans that are known already, which go along with any of them."""
    rows = [(part, 0, *columns, b"") for part, columns in made.items()]
    if len(known):
        rows.append((turn % parts, 0, b"", b"", b"", b"", b"", known.tobytes()))
    return _batch(rows) if rows else None


def _shared_here(keys: np.ndarray, ids: np.ndarray):
    """Entries grouped by key: (order, group of each ordered entry, group starts, smallest and largest id of each group)."""
    order = _order(keys)
    starts = _starts(keys[order])
    group = np.repeat(np.arange(len(starts)), np.diff(np.concatenate([starts, [len(order)]])))
    ranks = np.minimum(ids, LAST)[order]
    return order, group, starts, np.minimum.reduceat(ranks, starts), np.maximum.reduceat(ranks, starts)


def _probe(flush: _Flush, parts: int, turn: int) -> pa.RecordBatch | None:
    """First exchange: all windows of BLOCK words (mark 1: a block of the index; mark 2: several documents of this flush have it)."""
    ids, tags, counts, piece, place, inside = flush.layout()
    h = proposals(word_digests([w for part in flush.parts for w in part]))
    flush.parts.clear()
    valid = np.flatnonzero(inside[: len(h)] + BLOCK <= counts[piece[: len(h)]]) if len(h) else np.zeros(0, np.int64)
    if not len(valid):
        return None
    h, piece, place = h[valid], piece[valid], place[valid]
    ids, tags = ids[piece], tags[piece]
    marks = (place % BLOCK == 0).astype(np.uint8)
    order, group, starts, low, high = _shared_here(h, ids)
    repeated = np.zeros(len(h), bool)
    repeated[order] = (low != high)[group]
    # One entry stands for a digest that documents here share; their places are anchors already.
    lead = order[starts]
    marks[lead] = np.maximum.reduceat(marks[order], starts) | np.where(low != high, 2, 0).astype(np.uint8)
    keep = ~repeated
    keep[lead] = True
    known = _runs(ids[repeated], tags[repeated], place[repeated])
    h, ids, tags, place, marks = h[keep], ids[keep], tags[keep], place[keep], marks[keep]
    return _send(_pack(_part_of(h >> np.uint64(32), parts), h.astype(SHORT), ids, tags, place, marks), known, turn, parts)


def _part_of(bits: np.ndarray, parts: int) -> np.ndarray:
    return (bits % np.uint64(parts)).astype(np.uint16 if parts <= 1 << 16 else np.uint32)


def window_digests(words: list[bytes], places: np.ndarray) -> np.ndarray:
    """128-bit digests of the WINDOW words from each place on, as they stand with one space between."""
    raw = memoryview(b" ".join(words))
    ends = np.cumsum(np.fromiter(map(len, words), np.int64, len(words)) + 1)
    a = np.where(places > 0, ends[places - 1], 0).tolist()
    b = (ends[places + WINDOW - 1] - 1).tolist()
    strong = hashlib.blake2b
    return np.frombuffer(b"".join([strong(raw[x:y], digest_size=16).digest() for x, y in zip(a, b)]), LONG)


def _covered(lo: np.ndarray, hi: np.ndarray, first: int, n: int) -> np.ndarray:
    """Which of the places first ... first + n - 1 lie in an interval [lo, hi)."""
    steps = np.zeros(n + 1, np.int64)
    np.add.at(steps, np.clip(lo - first, 0, n), 1)
    np.add.at(steps, np.clip(hi - first, 0, n), -1)
    return np.cumsum(steps)[:n] > 0


def _wanted(spans: np.ndarray, first: int, words: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """(places, digests) of the windows around anchors that start in a piece of a document."""
    near = _covered(spans["lo"].astype(np.int64) - (WINDOW - BLOCK), spans["hi"].astype(np.int64) + 1, first, max(0, len(words) - WINDOW + 1))
    places = np.flatnonzero(near)
    return places, window_digests(words, places) if len(places) else np.zeros(0, LONG)


def _windows(flush: _Flush, parts: int, turn: int) -> pa.RecordBatch | None:
    """Second exchange: windows of WINDOW words around anchors, for the smallest document here that has each."""
    if not flush.held:
        return None
    ids, tags = (np.repeat(np.asarray(x, np.int64), flush.counts) for x in (flush.ids, flush.tags))
    place = np.concatenate([first + places for first, (places, _) in zip(flush.firsts, flush.parts)])
    keys = np.concatenate([digests for _, digests in flush.parts])
    order, group, starts, low, high = _shared_here(keys, ids)
    larger = np.zeros(len(keys), bool)
    larger[order] = np.minimum(ids, LAST)[order] > low[group]
    known = _runs(ids[larger], tags[larger], place[larger])
    keep = ~larger
    keys, ids, tags, place = keys[keep], ids[keep], tags[keep], place[keep]
    return _send(_pack(_part_of(keys["b"], parts), keys, ids, tags, place, np.zeros(len(keys), np.uint8)), known, turn, parts)


def _slice_rows(batches: Iterator[pa.RecordBatch], kind: np.dtype, n: int) -> Iterator[pa.RecordBatch]:
    """The rows of a part, its entries anew in rows for each of `n` slices by digest."""
    held, size = [], 0

    def out():
        keys, ids, tags, place, marks = (np.concatenate(c) for c in zip(*held))
        made = _pack((_first(keys).astype(np.uint64) * np.uint64(n) >> np.uint64(32)).astype(np.uint32), keys, ids, tags, place, marks)
        return _batch([(0, at, *columns, b"") for at, columns in made.items()])

    for batch in slices(batches, "keys", 1 << 21):
        for row in batch.to_pylist():
            if row["known"]:
                yield _batch([(0, 0, b"", b"", b"", b"", b"", row["known"])])
            if row["keys"]:
                held.append(_unpack(row, kind))
                size += len(held[-1][0])
        if size >= FLUSH << 2:
            yield out()
            held, size = [], 0
    if held:
        yield out()


def _gather(batches: Iterator[pa.RecordBatch], kind: np.dtype, decide) -> Iterator[pa.RecordBatch]:
    """Slice by slice, spans of the entries that `decide` picks; spans known before pass through."""
    held, now = [], None

    def out(spans: np.ndarray):
        for a in range(0, len(spans), 1 << 16):
            s = spans[a : a + (1 << 16)]
            yield pa.RecordBatch.from_arrays([pa.array(s[c]) for c in _SPAN.names], names=list(_SPAN.names))

    def work():
        keys, ids, tags, place, marks = (np.concatenate(c) for c in zip(*held))
        held.clear()
        for quarter in range(4):  # a part of the digests at a time needs a part of the memory
            of = np.flatnonzero(_first(keys) & np.uint32(3) == quarter)
            if not len(of):
                continue
            of = of[_order(keys[of])]
            starts = _starts(keys[of])
            chosen = of[decide(starts, np.diff(np.concatenate([starts, [len(of)]])), np.minimum(ids[of], LAST), marks[of])]
            chosen = chosen[np.lexsort((place[chosen], tags[chosen], ids[chosen]))]
            yield from out(_runs(ids[chosen], tags[chosen], place[chosen]))

    for batch in slices(batches, "keys", 1 << 22):
        for row in batch.to_pylist():
            if row["known"]:
                yield from out(np.frombuffer(row["known"], _SPAN))
            if row["keys"]:
                if row["slice"] != now and held:
                    yield from work()
                now = row["slice"]
                held.append(_unpack(row, kind))
    if held:
        yield from work()


def _meets(starts, size, ids, marks) -> np.ndarray:
    """Entries whose digest is a block of the index and stands in several documents, but for those that stand for known anchors."""
    block = np.maximum.reduceat(marks & 1, starts).astype(bool)
    several = (np.minimum.reduceat(ids, starts) != np.maximum.reduceat(ids, starts)) | (np.maximum.reduceat(marks, starts) >= 2)
    return np.repeat(block & several, size) & (marks < 2)


def _later(starts, size, ids, marks) -> np.ndarray:
    """Entries of documents that are not the smallest with their digest."""
    return ids > np.repeat(np.minimum.reduceat(ids, starts), size)


def _met(made: DataFrame, parts: int, cuts: int, kind: np.dtype, decide) -> DataFrame:
    """Spans that `decide` picks where packed rows of the same part meet."""
    sent = made.repartitionById(parts, F.col("part"))
    if cuts > 1:
        sent = in_workers(sent, lambda b: _slice_rows(b, kind, cuts), _ROW).sortWithinPartitions("slice")
    return in_workers(sent, lambda b: _gather(b, kind, decide), _SPANS)


def repeats(docs: DataFrame, spread: DataFrame, parts: int, cuts: int = 1) -> DataFrame:
    """(id, tag, lo, hi): starts of WINDOW-word windows that a smaller document has too. docs and spread: (id, tag, text), spread by id and tag."""
    most = min(max(FLUSH, 64 * parts), FLUSH_MOST)

    def flushes(pieces, make):
        flush, turn = _Flush(), TaskContext.get().partitionId()
        for piece in pieces:
            flush.add(*piece)
            if flush.held >= most:
                if (made := make(flush, parts, turn)) is not None:
                    yield made
                flush, turn = _Flush(), turn + 1
        if flush.held and (made := make(flush, parts, turn)) is not None:
            yield made

    def probes(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def pieces():
            for batch in slices(batches, "text", 1 << 20):
                for id_, tag, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), texts_of(batch)):
                    for first, words in word_lists(text.encode("utf-8", "surrogatepass"), BLOCK):
                        yield id_, tag, first, len(words), words, len(words)

        return flushes(pieces(), _probe)

    def windows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def pieces():
            for batch in slices(batches, "text", 1 << 20):
                for id_, tag, text, spans in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), texts_of(batch), batch.column(3).to_pylist()):
                    near = np.asarray(spans, "<i8").view([("lo", "<i4"), ("hi", "<i4")])
                    for first, words in word_lists(text.encode("utf-8", "surrogatepass"), WINDOW):
                        places, digests = _wanted(near, first, words)
                        if len(places):
                            yield id_, tag, first, len(places), (places, digests), len(places)

        return flushes(pieces(), _windows)

    # All columns of `spread` go into the function, so that both uses of it are the same exchange.
    anchors = _met(in_workers(docs.select("id", "tag", "text"), probes, _ROW), parts, cuts, SHORT, _meets)
    near = spread.join(by_document(anchors), ["id", "tag"])
    near = near.select("id", "tag", "text", "spans", *[c for c in near.columns if c not in ("id", "tag", "text", "spans")])
    near = near.sortWithinPartitions("id", "tag")  # so that a task that runs again makes the same flushes
    return _met(in_workers(near, windows, _ROW), parts, cuts, LONG, _later)


def by_document(spans: DataFrame) -> DataFrame:
    """(id, tag, spans): spans of each document, each as a long of two 32-bit halves, lo below hi."""
    both = F.shiftleft(F.col("hi").cast("long"), 32).bitwiseOR(F.col("lo").cast("long"))
    return spans.groupBy("id", "tag").agg(F.collect_list(both).alias("spans"))


_PIECE = re.compile(rb"[^\x20\x09-\x0D]+[\x20\x09-\x0D]*")


def sizes(df: DataFrame, part_bytes: int = PART_BYTES, slice_bytes: int = SLICE_BYTES) -> tuple[int, int]:
    """(parts, slices of a part) for all texts of df, from their bytes; the parts are as many as the session's shuffle partitions at least."""
    total = df.agg(F.sum(F.octet_length("text").cast("long"))).first()[0] or 0
    parts = max(shuffle_partitions(df.sparkSession), -(-total // part_bytes))
    return parts, max(1, -(-total // (parts * slice_bytes)))


def _without(text: str, spans: list[int] | None) -> tuple[int, int, str, str]:
    """(words, words removed, digest of the words that stay, the text that stays) of a text, chunk by chunk."""
    raw, digest, n, gone, kept, lead = text.encode("utf-8", "surrogatepass"), hashlib.sha256(), 0, 0, [], b""
    lo, hi = (x.astype(np.int64) for x in (np.asarray(spans or [], np.int64) & 0xFFFFFFFF, np.asarray(spans or [], np.int64) >> 32))
    for piece in chunks(raw):
        words = piece.split()
        stay = words
        if len(lo):
            # Spans name windows by their starts: the last one covers WINDOW words more.
            keep = (~_covered(lo, hi + WINDOW, n, len(words))).tolist()
            stay = [w for w, k in zip(words, keep) if k]
            kept += [p for p, k in zip(_PIECE.findall(piece), keep) if k]
        if stay:
            digest.update(lead + b" ".join(stay))
            lead = b" "
        n, gone = n + len(words), gone + len(words) - len(stay)
    return n, gone, digest.hexdigest(), b"".join(kept).decode("utf-8", "surrogatepass") if len(lo) else text


_MADE = {"n_words": "long", "n_removed": "long", "kept_sha256": "string", "kept": "string"}
_ARROW = {"long": pa.int64(), "string": pa.string()}


def dedup(df: DataFrame, parts: int | None = None, cuts: int | None = None) -> DataFrame:
    """df (doc_id, text, ...) with n_words, n_removed, kept_sha256 and `kept`, the text without the removed words, in place of the text."""
    if parts is None or cuts is None:
        sized = sizes(df)
        parts, cuts = parts or sized[0], cuts or sized[1]
    others = [c for c in df.columns if c not in ("doc_id", "text", *_MADE)]
    text = F.coalesce("text", F.lit(""))
    # Rows of one doc_id with different texts are told apart by bits of the text's hash; rows without a doc_id by more of them. Neither key is ever
    # null for the optimizer: a filter that only one of the two joins needed would make its exchange of the texts another one.
    bits = F.xxhash64(text)
    keyed = df.select(
        F.coalesce(F.col("doc_id").cast("long"), F.lit(LAST).bitwiseOR(F.shiftrightunsigned(bits, 2))).alias("id"), bits.bitwiseAND(F.lit((1 << 31) - 1)).cast("int").alias("tag"), text.alias("text"),
        F.struct(F.col("doc_id"), *[F.col(f"`{c}`") for c in others]).alias("row"),
    )
    spread = keyed.repartition(parts, "id", "tag")
    met = spread.join(by_document(repeats(keyed, spread, parts, cuts)), ["id", "tag"], "left").select("text", "spans", "row")
    shape = schema_plus(met.select("row").schema, _MADE)

    def run(batches):
        for batch in slices(batches, "text", 1 << 21):
            rows = [_without(t, s) for t, s in zip(texts_of(batch), batch.column(1).to_pylist())]
            made = [pa.array([r[k] for r in rows], _ARROW[t]) for k, t in enumerate(_MADE.values())]
            yield pa.RecordBatch.from_arrays([batch.column(2), *made], names=shape.names)

    return in_workers(met, run, shape).select(*[c if c in _MADE else F.col(f"row.`{c}`") for c in df.columns if c != "text" and c not in _MADE], *_MADE)


def op9_substrings(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every document without the words of passages that a smaller doc_id has too."""
    return dedup(documents(spark, sf_dir, "doc_id", "text")).select("doc_id", "n_words", "n_removed", "kept_sha256")


#: The rows of op9_substrings by looking at every window of every document.
ORACLE_SUBSTRINGS = r"""
WITH docs AS (SELECT row_number() OVER () AS r, doc_id, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') AS w FROM documents
), starts AS (SELECT r, doc_id, w, unnest(range(1, len(w) - 48)) AS i FROM docs WHERE len(w) >= 50
), windows AS (SELECT r, doc_id, i, sha256(array_to_string(w[i : i + 49], ' ')) AS h FROM starts
), firsts AS (SELECT h, min(coalesce(doc_id, 9223372036854775807)) AS d FROM windows GROUP BY h
), later AS (SELECT r, i FROM windows JOIN firsts USING (h) WHERE coalesce(doc_id, 9223372036854775807) > d
), gone AS (SELECT DISTINCT r, unnest(range(i, i + 50)) AS i FROM later
), removed AS (SELECT r, list(i) AS out FROM gone GROUP BY r
), words AS (SELECT d.r, d.w, g.i AS i, x.i AS x FROM (SELECT r, w, unnest(range(1, len(w) + 1)) AS i FROM docs JOIN removed USING (r)) g JOIN docs d ON d.r = g.r LEFT JOIN gone x ON x.r = g.r AND x.i = g.i
), kept AS (SELECT r, string_agg(w[i], ' ' ORDER BY i) FILTER (WHERE x IS NULL) AS k, count(x) AS n FROM words GROUP BY r)
SELECT d.doc_id, CAST(len(d.w) AS BIGINT) AS n_words, CAST(coalesce(k.n, 0) AS BIGINT) AS n_removed, sha256(CASE WHEN k.r IS NULL THEN array_to_string(d.w, ' ') ELSE coalesce(k.k, '') END) AS kept_sha256
FROM docs d LEFT JOIN kept k USING (r)
"""


def pipeline_substrings(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without repeated passages; those that had words and have none left go."""
    done = dedup(packed(docs, "doc_id", "text")).where("n_words = 0 or n_removed < n_words")
    changed = {"text": F.col("kept")}
    if "n_chars" in docs.columns:
        changed["n_chars"] = F.when(F.col("n_removed") > 0, F.length("kept").cast("long")).otherwise(F.col(f"{REST}.n_chars"))
    return unpacked(done, docs, "doc_id", **changed)
