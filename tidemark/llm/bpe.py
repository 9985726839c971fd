"""Byte-level BPE encoding and decoding with the tokenizers library over Arrow batches.

A rank file lists byte strings in the order in which they may be merged. The library wants
characters, so each byte gets a character of its own (`byte_characters`), and each rank above
the single bytes becomes the one merge that forms it from lower ranks. Encoding is cut at
spaces that stand before a visible character: the split pattern always has a boundary
there, so pieces between such spaces can be encoded alone and their ids be kept in a memo.

Defined results: a null text counts as empty and gives no ids; rows stay as they are, repeats and
ties included; other columns pass through, a column named like an output is replaced; an empty table gives no rows. Texts of any
length are encoded whole, a few MB of them at a time in a worker. Ids outside
the vocabulary raise ValueError in decoding. The strings of special tokens are ordinary text, unless a `Coder` is told otherwise.
"""

from __future__ import annotations

import base64
import re
import struct
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
from tidemark import _tokenizer_assets
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from tokenizers import Regex, Tokenizer, decoders, models, pre_tokenizers

from tidemark.llm.common import documents, in_workers, schema_plus, schema_with, slices, texts_of, with_column

RANKS = _tokenizer_assets.path("byte_bpe_50k.tiktoken")

#: A space before something other than a visible character, for which the quick cut is not valid.
_ODD_SPACE = re.compile(r" (?!\S)")
_CUT = re.compile(r" (?=\S)")
_MEMO_LENGTH = 200
_MARKS = ".,;:!?|#*$%&"
_LETTERS = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyzÀÁÂÃÄÅÆÇÈÉÊËÌÍÎÏÑÒÓÔÕÖØÙÚÛÜßàáâãäåæçèéêëìíîïñòóôõöøùúûüÿ")


def byte_characters() -> list[str]:
    """The character of each byte: itself if it is printable in Latin-1, else the next one from 256 on."""
    shown = {*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)}
    hidden = iter(range(256, 512))
    return [chr(b) if b in shown else chr(next(hidden)) for b in range(256)]


def read_ranks(path: str) -> list[bytes]:
    """Token bytes by id."""
    with open(path, "rb") as f:
        pairs = [line.split() for line in f if line.strip()]
    tokens = [b""] * (1 + max(int(r) for _, r in pairs))
    for token, rank in pairs:
        tokens[int(rank)] = base64.b64decode(token)
    return tokens


def _halves(token: bytes, rank: int, ranks: dict[bytes, int]) -> tuple[bytes, bytes]:
    """The two lower tokens that are the last to merge into `token`."""
    parts = [token[i : i + 1] for i in range(len(token))]
    while len(parts) > 2:
        order = [(ranks.get(a + b, rank), i) for i, (a, b) in enumerate(zip(parts, parts[1:]))]
        best, i = min(order)
        if best >= rank:
            raise ValueError(f"rank {rank} cannot be formed from lower ranks")
        parts[i : i + 2] = [parts[i] + parts[i + 1]]
    return parts[0], parts[1]


@lru_cache(maxsize=4)
def tokenizer_json(path: str = RANKS, pattern: str | None = None) -> str:
    """The rank file as a definition that the tokenizers library reads."""
    tokens, chars = read_ranks(path), byte_characters()
    ranks = {t: i for i, t in enumerate(tokens)}
    spell = lambda t: "".join(chars[b] for b in t)
    merges = [tuple(map(spell, _halves(t, i, ranks))) for i, t in enumerate(tokens) if len(t) > 1]
    made = Tokenizer(models.BPE(vocab={spell(t): i for i, t in enumerate(tokens)}, merges=merges))
    made.pre_tokenizer = pre_tokenizers.Sequence([
        pre_tokenizers.Split(Regex(pattern or _tokenizer_assets.PATTERN), "isolated"),
        pre_tokenizers.ByteLevel(add_prefix_space=False, use_regex=False),
    ])
    made.decoder = decoders.ByteLevel()
    return made.to_str()


def _packed(ids: list[int]) -> bytes:
    return struct.pack(f"<{len(ids)}I", *ids)


class Coder:
    """Encodes texts with a tokenizer; pieces between spaces are looked up before they are encoded.

    special_as_text: whether the strings of special tokens in a text are ordinary text, or stand for those tokens' ids.
    """

    def __init__(self, tokenizer: Tokenizer, memo: int = 150_000, special_as_text: bool = True):
        tokenizer.encode_special_tokens = special_as_text
        self.tokenizer, self.model = tokenizer, tokenizer.model
        # Texts that hold one of these go to the library whole: added tokens may reach over spaces.
        self.whole = [t.content for t in tokenizer.get_added_tokens_decoder().values() if not (t.special and special_as_text)]
        self.characters = dict(enumerate(byte_characters()))
        self.heads = _Memo(self.piece, "", None, memo // 4)
        self.tails = _Memo(self.piece, " ", self.heads, memo)

    def piece(self, text: str) -> bytes:
        if _LETTERS.issuperset(text.removeprefix(" ")) and text != " ":  # one match of the split pattern: straight to the merges
            spelled = text.encode().decode("latin-1").translate(self.characters)
            return _packed([t.id for t in self.model.tokenize(spelled)])
        return _packed(self.tokenizer.encode(text, add_special_tokens=False).ids)

    def ids(self, text: str) -> bytes:
        """The ids of a whole text, as little-endian unsigned 32-bit integers."""
        if self.whole and any(t in text for t in self.whole):
            return _packed(self.tokenizer.encode(text, add_special_tokens=False).ids)
        parts = _CUT.split(text) if _ODD_SPACE.search(text) else text.split(" ")
        first = parts[0]
        if not first:  # the text is empty or starts with a space
            return b"".join(map(self.tails.__getitem__, parts[1:]))
        if len(parts) == 1:
            return self.heads[first]
        return self.heads[first] + b"".join(map(self.tails.__getitem__, parts[1:]))

    def offsets(self, text: str) -> list[tuple[int, int, int]]:
        """(id, first character, character after the last) of each token; tokens that share a character overlap."""
        e = self.tokenizer.encode(text, add_special_tokens=False)
        return [(i, a, b) for i, (a, b) in zip(e.ids, e.offsets)]


class _Memo(dict):
    """Ids by piece, for pieces that stand after `before`; rare pieces are put together from their parts."""

    def __init__(self, encode, before: str, inner: "_Memo | None", most: int):
        self.most = most
        self.encode, self.before, self.inner = encode, before, self if inner is None else inner

    def __missing__(self, piece: str) -> bytes:
        if 1 < len(piece) <= _MEMO_LENGTH:
            # A boundary lies between a letter and the marks after it, and on both sides of a lone line end.
            stem = piece.rstrip(_MARKS)
            if stem and len(stem) < len(piece) and stem[-1] in _LETTERS:
                return self[stem] + self.inner[piece[len(stem) :]]
            i = piece.find("\n")
            if 0 < i < len(piece) - 1 and not piece[i - 1].isspace() and not piece[i + 1].isspace():
                return self[piece[:i]] + self.inner["\n"] + self.inner[piece[i + 1 :]]
        ids = self.encode(self.before + piece)
        if len(piece) <= _MEMO_LENGTH and len(self) < self.most:
            self[piece] = ids
        return ids


@lru_cache(maxsize=2)
def coder(definition: str, memo: int = 150_000, special_as_text: bool = True) -> Coder:
    """One for each Python worker; its memo of up to `memo` pieces lasts over batches and tasks."""
    return Coder(Tokenizer.from_str(definition), memo, special_as_text)


class ByteTable:
    """Decoding: ids to bytes through the reversed byte table, bytes to characters across tokens."""

    def __init__(self, definition: str):
        back = {c: b for b, c in enumerate(byte_characters())}
        vocab = Tokenizer.from_str(definition).get_vocab(with_added_tokens=False)
        self.tokens = [b""] * (1 + max(vocab.values(), default=-1))
        for token, i in vocab.items():
            self.tokens[i] = bytes(back[c] for c in token)

    def join(self, ids: bytes) -> bytes:
        try:
            return b"".join(map(self.tokens.__getitem__, np.frombuffer(ids, "<u4").tolist()))
        except IndexError:
            raise ValueError("an id is not in the vocabulary") from None

    def pieces(self, ids: bytes) -> list[str]:
        """The text that each id completes; a character split over ids comes with its last one."""
        import codecs

        reader = codecs.getincrementaldecoder("utf-8")("replace")
        values = np.frombuffer(ids, "<u4").tolist()
        return [reader.decode(self.tokens[i], k == len(values) - 1) for k, i in enumerate(values)]


@lru_cache(maxsize=2)
def byte_table(definition: str) -> ByteTable:
    return ByteTable(definition)


def encode(df: DataFrame, definition: str, text: str = "text", out: str = "ids", keep_text: bool = False) -> DataFrame:
    """Adds `out`: the ids of `text`, as a binary column of little-endian unsigned 32-bit integers."""
    shape = schema_with(df, out, "binary", drop=None if keep_text else text)
    sent = df.sparkSession.sparkContext.broadcast(definition)  # one vocabulary: a few MB at any input size

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        code = coder(sent.value)
        for batch in slices(batches, text):
            done = with_column(batch, out, pa.array([code.ids(t) for t in texts_of(batch, text)], pa.binary()))
            yield done.select(shape.names)

    return in_workers(df, run, shape)


def encode_with_offsets(df: DataFrame, definition: str, text: str = "text", out: str = "tokens") -> DataFrame:
    """Adds `out`: an array of (id, start, end), character positions in the text."""
    shape = schema_with(df, out, "array<struct<id:int,start:int,end:int>>")
    sent = df.sparkSession.sparkContext.broadcast(definition)
    kind = pa.list_(pa.struct([("id", pa.int32()), ("start", pa.int32()), ("end", pa.int32())]))

    def run(batches):
        code = coder(sent.value)
        for batch in slices(batches, text, 1 << 20):
            rows = [[{"id": i, "start": a, "end": b} for i, a, b in code.offsets(t)] for t in texts_of(batch, text)]
            yield with_column(batch, out, pa.array(rows, kind)).select(shape.names)

    return in_workers(df, run, shape)


def decode(df: DataFrame, definition: str, ids: str = "ids", out: str = "decoded") -> DataFrame:
    """Adds `out`: the bytes that the ids stand for (null ids: none)."""
    shape = schema_with(df, out, "binary")
    sent = df.sparkSession.sparkContext.broadcast(definition)

    def run(batches):
        back = byte_table(sent.value)
        for batch in slices(batches, ids):
            made = [back.join(b or b"") for b in batch.column(batch.schema.get_field_index(ids)).to_pylist()]
            yield with_column(batch, out, pa.array(made, pa.binary())).select(shape.names)

    return in_workers(df, run, shape)


def round_trip(df: DataFrame, definition: str, text: str = "text") -> DataFrame:
    """`encode` and `decode` in one pass: adds `ids` and `decoded` in place of the text, with one Python worker a task instead of two."""
    shape = schema_plus(df.schema, {"ids": "binary", "decoded": "binary"}, drop=text)
    sent = df.sparkSession.sparkContext.broadcast(definition)  # one vocabulary: a few MB at any input size

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        code, back = coder(sent.value), byte_table(sent.value)
        for batch in slices(batches, text, 4 << 20):
            made = [code.ids(t) for t in texts_of(batch, text)]
            batch = with_column(batch, "ids", pa.array(made, pa.binary()))
            yield with_column(batch, "decoded", pa.array([back.join(b) for b in made], pa.binary())).select(shape.names)

    return in_workers(df, run, shape)


def op1_byte_bpe(spark: SparkSession, sf_dir: str, ranks: str = RANKS) -> DataFrame:
    """Every whole text encoded by the rank file and decoded again, with digests of both."""
    coded = round_trip(documents(spark, sf_dir, "doc_id", "text"), tokenizer_json(ranks))
    return coded.select(
        "doc_id", F.floor(F.length("ids") / 4).cast("long").alias("n_tokens"), F.sha2("ids", 256).alias("ids_sha256"), F.sha2("decoded", 256).alias("decoded_sha256")
    )


def pipeline_encode(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The last stage: doc_id, the number of ids, the ids, and whether decoding gives the text back."""
    kept = docs.select("doc_id", "lang", "source", F.coalesce("text", F.lit("")).alias("text"))
    coded = round_trip(kept.withColumn("text_sha256", F.sha2(F.encode("text", "UTF-8"), 256)), tokenizer_json(RANKS))
    return coded.select(
        "doc_id", "lang", "source", F.floor(F.length("ids") / 4).cast("long").alias("n_tokens"), F.sha2("ids", 256).alias("ids_sha256"), "ids",
        (F.sha2("decoded", 256) == F.col("text_sha256")).alias("round_trip"),
    )
