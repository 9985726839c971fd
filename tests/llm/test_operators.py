"""The ten operators against brute force, on odd rows and on the given tables."""

import base64
import collections
import itertools
import hashlib
import random
import re
import struct
import zlib

import duckdb
import numpy as np
import pyarrow as pa
import pytest
from tidemark import _tokenizer_assets
import tiktoken
import xxhash
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F
from tokenizers import Tokenizer

from tidemark.llm import bpe, chat, jpeg, licenses, media, mixing, quality, simhash, substrings, token_store, toxicity

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"
WORD = r"[^\x20\x09-\x0D]+"


def lower(t):
    return re.sub("[A-Z]", lambda m: m[0].lower(), t)


@pytest.fixture(scope="module")
def odd(spark):
    """Nulls, empty and long texts, ties and repeated rows."""
    long = " ".join(f"w{i % 977}" for i in range(30_000))
    passage = " ".join(f"p{i}" for i in range(70))
    rows = [
        (1, None, "en", "a", None), (2, "", None, None, 0), (3, " \t\n ", "en", "a", 4), (4, long, "de", None, 9), (5, passage + " tail", "en", "a", 9), (6, "head one " + passage, "en", "b", 9),
        (6, "head one " + passage, "en", "b", 9), (7, passage, "en", "b", 9), (7, "other " + passage, None, "b", 9), (None, passage + " none", "fr", "b", 9), (8, "déjà\u3000vu 😀 <|endoftext|>\r\n\x85x", "fr", "c", 9),
        (9, "Released under the MIT License. MIT license", "en", "c", 9), (10, "x" * 70_000, "en", "c", 9), (11, "a b", "en", "c", 9), (12, "A B", "en", "c", 9),
    ]
    return spark.createDataFrame(rows, SCHEMA)


def write(tmp_path_factory, df, name="documents"):
    d = str(tmp_path_factory.mktemp("sf"))
    df.write.parquet(f"{d}/{name}.parquet")
    return d


@pytest.fixture(scope="module")
def odd_dir(spark, odd, tmp_path_factory):
    return write(tmp_path_factory, odd)


@pytest.fixture(scope="module")
def empty_dir(spark, tmp_path_factory):
    return write(tmp_path_factory, spark.createDataFrame([], SCHEMA))


@pytest.fixture(scope="module")
def tik():
    ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, open(bpe.RANKS, "rb"))}
    return tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})


def texts(spark, d):
    return [(r.doc_id, r.text or "") for r in spark.read.parquet(f"{d}/documents.parquet").collect()]


def ids_of(tik, t):
    return np.array(tik.encode_ordinary(t), "<u4").tobytes()


OPERATORS = [bpe.op1_byte_bpe, token_store.op2_token_store, mixing.op3_pareto_mix, licenses.op4_license_scan, media.op5_media, simhash.op6_simhash, substrings.op9_substrings, quality.op10_quality]


@pytest.mark.parametrize("op", OPERATORS)
def test_odd_and_empty_tables(spark, odd_dir, empty_dir, op):
    assert op(spark, empty_dir).count() == 0
    assert op(spark, odd_dir).count() == 15


# 1


@settings(deadline=None, max_examples=200)
@given(st.text(max_size=60))
def test_bpe_is_tiktokens(t):
    test_bpe_is_tiktokens.tik = getattr(test_bpe_is_tiktokens, "tik", None) or tiktoken.Encoding(
        "own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks={base64.b64decode(a): int(b) for a, b in map(bytes.split, open(bpe.RANKS, "rb"))}, special_tokens={}
    )
    t = t.encode("utf-8", "ignore").decode()
    c, table = bpe.coder(bpe.tokenizer_json()), bpe.byte_table(bpe.tokenizer_json())
    ids = c.ids(t)
    assert ids == ids_of(test_bpe_is_tiktokens.tik, t) and table.join(ids) == t.encode() and "".join(table.pieces(ids)) == t
    assert [x[0] for x in c.offsets(t)] == np.frombuffer(ids, "<u4").tolist()


def test_bpe_near_spaces(tik):
    random.seed(1)
    alphabet = list(" \n\t  aB9'sé\u3000\xa0\x85\x1c\r.,-#$日😀½") + ["'s", "'ll", "  ", "<|endoftext|>", "word", "ing"]
    c = bpe.coder(bpe.tokenizer_json())
    for _ in range(5000):
        t = "".join(random.choice(alphabet) for _ in range(random.randint(0, 12)))
        assert c.ids(t) == ids_of(tik, t)


def test_op1(spark, sf, odd_dir, tik):
    for d in (sf, odd_dir):
        want = collections.Counter((i, len(b := ids_of(tik, t)) // 4, hashlib.sha256(b).hexdigest(), hashlib.sha256(t.encode()).hexdigest()) for i, t in texts(spark, d))
        assert collections.Counter(map(tuple, bpe.op1_byte_bpe(spark, d).collect())) == want


def test_encode_decode_offsets_columns(spark, odd, tik):
    d = bpe.tokenizer_json()
    clash = odd.withColumn("ids", F.lit("mine"))
    got = bpe.decode(bpe.encode(clash, d, keep_text=True), d).collect()
    assert all(bytes(r.ids) == ids_of(tik, r.text or "") and bytes(r.decoded) == (r.text or "").encode() for r in got)
    spans = bpe.encode_with_offsets(odd.where("doc_id = 8"), d).first()
    t = spans.text
    assert [(x.start, x.end) for x in spans.tokens][0] == (0, 1) and spans.tokens[-1].end == len(t)
    with pytest.raises(Exception, match="vocabulary"):
        bpe.decode(spark.createDataFrame([(bytearray(b"\xff\xff\xff\x00"),)], "ids binary"), d).collect()


# 2


@settings(deadline=None, max_examples=100)
@given(st.lists(st.one_of(st.integers(0, 255), st.integers(0, 2**32 - 1)), max_size=1500))
def test_levels(values):
    levels = token_store.Levels.read(token_store.Levels.of(np.array(values, np.uint32)).write())
    assert levels.all().tolist() == values
    for i in list(range(0, len(values), 97)) + ([len(values) - 1] if values else []):
        assert levels.get(i) == values[i]
    with pytest.raises(IndexError):
        levels.get(len(values))


def test_op2(spark, sf, odd_dir, tik):
    for d in (sf, odd_dir):
        start, want = 0, []
        for i, t in sorted(texts(spark, d), key=lambda r: (r[0] is not None, r[0] or 0, r[1].encode())):
            b = ids_of(tik, t) + b"\2\0\0\0"
            want.append((i, start, len(b) // 4, zlib.crc32(b)))
            start += len(b) // 4
        assert sorted(map(tuple, token_store.op2_token_store(spark, d).collect()), key=lambda r: r[1]) == want


@pytest.mark.parametrize("as_text", [True, False])
def test_op2_encodes_as_the_library(spark, sf, as_text):
    """The library itself as oracle, in both ways that it has with the strings of special tokens."""
    t = Tokenizer.from_file(token_store.TOKENIZER)
    t.encode_special_tokens = as_text
    c = token_store.coder(t.to_str(), 1000, as_text)
    random.seed(9)
    alphabet = ["<|endoftext|>", "<|endoftext", "|>", " ", "  ", "\n", "\t", "a", "B9", "'s", "é", "😀", "word", "ing", "\u3000", ".", "<|"]
    whole = [x for _, x in texts(spark, sf)]
    for x in [*("".join(random.choice(alphabet) for _ in range(random.randint(0, 12))) for _ in range(6000)), *whole]:
        assert np.frombuffer(c.ids(x), "<u4").tolist() == t.encode(x, add_special_tokens=False).ids
    with open(token_store.TOKENIZER) as f:
        store = token_store.write_store(spark.createDataFrame([(1, "a <|endoftext|> b")], "doc_id long, text string"), f.read(), special_as_text=as_text)
    got = np.frombuffer(token_store.read_documents(store).first().ids, "<u4").tolist()
    assert got == [*t.encode("a <|endoftext|> b", add_special_tokens=False).ids, 2] and (50256 in got) != as_text


def test_random_access(spark, sf, tik):
    with open(token_store.TOKENIZER) as f:
        store = token_store.write_store(spark.read.parquet(f"{sf}/documents.parquet"), f.read(), segment_ids=5000)
    every = np.concatenate([np.frombuffer(ids_of(tik, t) + b"\2\0\0\0", "<u4") for _, t in sorted(texts(spark, sf))])
    places = spark.createDataFrame([(p,) for p in (0, 1, 4999, 5000, len(every) - 1, len(every), -1)], "place long")
    got = {r.place: r.token for r in token_store.tokens_at(store, places).collect()}
    assert got == {p: int(every[p]) for p in (0, 1, 4999, 5000, len(every) - 1)}


# 3


def test_op3(spark, sf, odd_dir):
    for d in (sf, odd_dir):
        rows = mixing.op3_pareto_mix(spark, d).collect()
        sizes = collections.Counter()
        for i, t in texts(spark, d):
            sizes[i] += len(re.findall(WORD, t))
        by, most = collections.defaultdict(int), collections.defaultdict(int)
        for r in rows:
            assert r.taken in (0, r.size, 2 * r.size)
            by[r.source] += r.taken
            most[r.source] = max(most[r.source], r.size)
        goal = {r.source: (r.target, r.source_size) for r in rows}
        assert all(abs(by[s] - t) <= most[s] / 2 + 1e-6 and t <= 2 * n + 1e-6 for s, (t, n) in goal.items())
        assert abs(sum(t for t, _ in goal.values()) - 1.5 * sum(n for _, n in goal.values())) < 1e-3
        # The level by resharing until nothing is above its cap.
        names = sorted((s for s in goal if s is not None)) + ([None] if None in goal else [])
        weight = {s: (3, 1, 2)[k % 3] for k, s in enumerate(names)}
        left, open_, want = 1.5 * sum(n for _, n in goal.values()), set(names), {}
        while open_:
            over = [s for s in open_ if left * weight[s] / sum(weight[x] for x in open_) >= 2 * goal[s][1]]
            if not over:
                want |= {s: left * weight[s] / sum(weight[x] for x in open_) for s in open_}
                break
            for s in over:
                want[s] = 2.0 * goal[s][1]
            left -= sum(want[s] for s in over)
            open_ -= set(over)
        assert all(abs(want[s] - goal[s][0]) < 1e-6 for s in names)
        assert sorted(map(tuple, rows), key=repr) == sorted(map(tuple, mixing.op3_pareto_mix(spark, d).collect()), key=repr)


def _mix(sizes, target):
    """{doc: (expected copies, words taken)} of one source: c by trial of every number of full classes, the sample by sorting all documents."""
    appeal = {i: 2 + len(bin(n)) - 2 for i, n in sizes.items() if n}
    order = sorted(set(appeal.values()), reverse=True)
    for full in range(len(order) + 1):
        capped = sum(2 * n for i, n in sizes.items() if n and appeal[i] in order[:full])
        rest = sum(n * appeal[i] for i, n in sizes.items() if n and appeal[i] in order[full:])
        c = (target - capped) / rest if rest else 0
        if full == len(order) or c * order[full] < 2:
            break
    e = {i: min(2, c * appeal[i]) if appeal[i] in order[full:] else 2.0 for i in appeal}
    wanted = target - sum(int(e[i]) * sizes[i] for i in e)
    u = {i: (int(hashlib.md5(f"mix-1|{i}".encode()).hexdigest()[:12], 16) + 0.5) / 2**48 for i in e}
    p = {i: e[i] - int(e[i]) for i in e}
    drawn = sorted((i for i in e if p[i] > 0), key=lambda i: (u[i] / (1 - u[i]) / (p[i] / (1 - p[i])), i))
    upto, taken = 0, {i: int(e[i]) * sizes[i] for i in e}
    for i in drawn:
        upto += sizes[i]
        if upto - sizes[i] / 2 > wanted:
            break
        taken[i] += sizes[i]
    return {i: (e.get(i, 0), taken.get(i, 0)) for i in sizes}


def test_op3_takes_by_pareto_order(spark, sf, tmp_path_factory):
    random.seed(3)
    rows = [(i, " ".join("w" * random.choice([0, 1, 3, 20, 300, 2000])), "en", random.choice("aab"), 0) for i in range(3000)]
    d = write(tmp_path_factory, spark.createDataFrame(rows, SCHEMA))
    for folder in (sf, d):
        got = collections.defaultdict(dict)
        for r in mixing.op3_pareto_mix(spark, folder).collect():
            got[r.source][r.doc_id] = r
        for of in got.values():
            want = _mix({i: r.size for i, r in of.items()}, next(iter(of.values())).target)
            assert {i: r.taken for i, r in of.items()} == {i: w for i, (_, w) in want.items()}


def test_op3_inclusion_is_unequal(spark):
    """Over many seeds a document is taken as often as its expected copies say, which grow with its appeal."""
    sizes = spark.createDataFrame([(i, "s", (1, 100)[i % 2]) for i in range(400)] + [(1000, "t", 8000)], "doc_id long, source string, size long")
    sizes = sizes.withColumn("appeal", mixing.appeal(F.col("size")).cast("long")).cache()
    goals = mixing.targets(sizes).cache()
    classes = mixing.expected_copies(sizes, goals).cache()
    e = {r.appeal: r.expected for r in classes.where("source = 's'").collect()}
    assert e[3] < e[9] <= 2 and sum(r.expected * (1 if r.appeal == 3 else 100) * 200 for r in classes.where("source = 's'").collect()) == pytest.approx(goals.where("source = 's'").first().target)
    seen = collections.Counter()
    for k in range(12):
        for r in mixing.copies(sizes, goals, classes, mixing.cuts(sizes, classes, f"seed {k}"), f"seed {k}").where("source = 's'").groupBy("appeal").agg(F.avg("copies").alias("n")).collect():
            seen[r.appeal] += r.n / 12
    assert all(abs(seen[a] - e[a]) < 0.06 for a in e)


def test_op3_sql(spark, sf):
    con = duckdb.connect()
    con.execute(f"CREATE VIEW documents AS SELECT * FROM '{sf}/documents.parquet'")
    want = con.execute(mixing.ORACLE_MIX.format(documents="documents")).df()
    got = mixing.op3_pareto_mix(spark, sf).toPandas()
    assert got.sort_values("doc_id").values.tolist() == want.sort_values("doc_id")[got.columns].values.tolist()


# 4


def test_op4(spark, sf, odd_dir):
    for d in (sf, odd_dir):
        want = collections.Counter()
        for i, t in texts(spark, d):
            w = re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", lower(t))
            b = sorted((k, label) for p, label in licenses.PHRASES.items() for k in range(len(w)) if w[k : k + len(p.split())] == p.split())
            want[(i, len(w), len(b), b[0][0] if b else None, b[-1][0] if b else None, ",".join(sorted({x for _, x in b})))] += 1
        rows = licenses.op4_license_scan(spark, d).collect()
        assert collections.Counter(tuple(r)[:6] for r in rows) == want
        assert all(0 <= r.score <= 1 and set(r.base_labels.split(",")) - {""} <= set(r.labels.split(",")) for r in rows)


def test_templates_are_found_where_they_stand():
    index = licenses.Index()
    for label, text, _ in licenses.TEMPLATES:
        w = licenses.words("Some words before. " + text + " and after")
        found = index.matches(w, index.vocabulary.intersection(w), {x: 1.0 for x in index.vocabulary})
        assert (label, 3, 1.0) in found
    w = licenses.words("the software is provided to any person of this file and the license of the work")
    assert index.matches(w, index.vocabulary.intersection(w), {}) == []


def _every_start(index, of):
    """The uncapped search: every template at every start."""
    found = []
    for label, ws, keys in index.templates:
        for start in range(-len(ws), len(of)):
            n = sum(0 <= start + k < len(of) and of[start + k] == w for k, w in enumerate(ws))
            near = of[max(0, start - licenses.NEAR) : max(0, start + len(ws) + licenses.NEAR)]
            if n >= licenses.LEAST_VOTES and n / len(ws) >= licenses.LEAST_SHARE and all(any(near[i : i + len(k)] == k for i in range(len(near))) for k in keys):
                found.append((label, max(start, 0), n / len(ws)))
    return sorted(found)


def test_no_notice_hides_another(spark):
    index = licenses.Index()
    notices = [t for _, t, _ in licenses.TEMPLATES]
    prose = "in any case you use this form of the source files under the terms of work for any purpose and the following conditions may not obtain a copy "
    cut = [" ".join(w for i, w in enumerate(t.split()) if i % 5 != 2) for t in notices]
    files = [f"{a} and then {b}" for a, b in itertools.combinations(notices, 2)] + [" or ".join(x) for x in itertools.islice(itertools.combinations(notices, 3), 0, None, 4)]
    files += [prose * 5 + t for t in (*notices, *cut)] + [" ".join(t.split()[2:]) for t in notices] + ["\n".join(cut)]
    rarities = [{}, {w: len(w) for w in index.vocabulary}, {w: -len(w) for w in index.vocabulary}]
    for n, f in enumerate(files):
        w = licenses.words(f)
        assert index.matches(w, index.vocabulary.intersection(w), rarities[n % 3]) == _every_start(index, w)
    rows = licenses.scan(spark.createDataFrame(list(enumerate(files)), "doc_id long, text string")).select("doc_id", "license.labels").collect()
    for r in rows:
        w = licenses.words(files[r.doc_id])
        assert r.labels == ",".join(sorted({x for _, x in index.base(w, frozenset(w))} | {x[0] for x in _every_start(index, w)}))


def test_all_notices_in_a_long_file(spark):
    """Every notice stands in a file of 1 MB of prose made of the notices' own words, beside the real rarities of a corpus."""
    rng = random.Random(2)
    vocabulary = sorted({w for _, t, _ in licenses.TEMPLATES for w in t.split()}) + [f"word{i}" for i in range(300)]
    prose = lambda n: " ".join(rng.choice(vocabulary) for _ in range(n))
    file = prose(10_000) + " ".join(" . " + t + " . " + prose(12_000) for _, t, _ in licenses.TEMPLATES)
    assert len(file) > 1_000_000
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet").select("doc_id", "text")
    out = licenses.scan(docs.unionByName(spark.createDataFrame([(-1, file)], "doc_id long, text string")).withColumn("license", F.lit("mine")).withColumn("a.b", F.lit(1)))
    assert "a.b" in out.columns and out.columns.count("license") == 1
    row = out.where("doc_id = -1").select("license.*").first()
    assert set(row.labels.split(",")) == {x for x, _, _ in licenses.TEMPLATES} and sum(p.share == 1 for p in row.places) == len(licenses.TEMPLATES)
    assert row.score == 1.0 and row.base_labels == "apache,gpl,mit"


# 5


@settings(deadline=None, max_examples=60)
@given(st.text(max_size=3000))
def test_media_round_trip(t):
    t = t.encode("utf-8", "ignore").decode()
    payload = media.payload_of(t)
    file = media.write_avi(payload)
    length, rate, images = media.parse_avi(file)
    assert media.decode_frames(images).tobytes()[:length] == payload and len(payload) % 64 == 0 and payload.rstrip(b"\0") == t.encode().rstrip(b"\0") and rate == 25
    with pytest.raises(ValueError):
        media.parse_avi(file[:-1])


def test_every_sample_and_code():
    s = np.random.default_rng(0).integers(0, 256, (3, media.HEIGHT, media.WIDTH)).astype(np.uint8)
    assert (media.decode_frames(media.encode_frames(s)) == s).all()
    assert len(set(media.CODE.tolist())) == 511 and media.CODE.max() < 511
    calm, busy = np.full((20, 16, 64), 40, np.uint8), np.full((20, 16, 64), 200, np.uint8)
    assert media.cuts(np.concatenate([calm, busy]))[0].tolist() == [0, 20]


def test_op5(spark, sf, odd_dir):
    for d in (sf, odd_dir):
        want = collections.Counter((i, len(t.encode()), len(p := media.payload_of(t)), hashlib.sha256(p).hexdigest(), zlib.crc32(p[-64:])) for i, t in texts(spark, d))
        rows = media.op5_media(spark, d).collect()
        assert collections.Counter(tuple(r)[:5] for r in rows) == want
    one = media.read_media(media.to_media(spark.read.parquet(f"{sf}/documents.parquet")))
    for r in media.clips(one).groupBy("doc_id").agg(F.min("start_s").alias("a"), F.max("end_s").alias("b"), F.sum("frames").alias("n")).collect():
        assert r.a == 0 and abs(r.b - r.n / 25) < 1e-9


def _feature(payload):
    """The feature string from the payload itself, frame by frame."""
    frames = [payload[i : i + 1024].ljust(1024, b"\0") for i in range(0, len(payload), 1024)]
    hists = [[sum(b >> 4 == k for b in f) for k in range(16)] for f in frames]
    moved = [sum(abs(x - y) for x, y in zip(a, b)) / 2048 for a, b in zip(hists, hists[1:])]
    starts = [0]
    for i, m in enumerate(moved):
        before = moved[max(0, i - 8) : i]
        if m > max(0.08, 1.5 * sum(before) / len(before) if before else 0):
            starts.append(i + 1)
    longest = max(b - a for a, b in zip(starts, [*starts[1:], len(frames)]))
    mark = hashlib.md5(np.array(hists, "<i4").tobytes()).hexdigest()[:16]
    return f"frames={len(frames)};shots={len(starts)};longest={longest};histogram={mark}"


def test_op5_media_and_features(spark, sf, odd_dir):
    for d in (sf, odd_dir):
        want = collections.Counter()
        for i, t in texts(spark, d):
            p = media.payload_of(t)
            file = media.write_avi(p)
            want[i, len(file), hashlib.sha256(file).hexdigest(), _feature(p)] += 1
        rows = media.op5_media(spark, d).select("doc_id", "media_bytes", "media_sha256", "feature").collect()
        assert collections.Counter(map(tuple, rows)) == want


def _huffman(lengths, symbols):
    out, at, code = {}, 0, 0
    for n, count in enumerate(lengths, 1):
        for _ in range(count):
            out[symbols[at]] = format(code, f"0{n}b")
            at, code = at + 1, code + 1
        code <<= 1
    return out


def _signed_bits(v):
    s = abs(v).bit_length()
    return s, format(v if v > 0 else v + (1 << s) - 1, f"0{s}b") if s else ""


def _scan_bytes(bits):
    bits += "1" * (-len(bits) % 8)
    return int(bits, 2).to_bytes(len(bits) // 8, "big").replace(b"\xff", b"\xff\0") if bits else b""


def _foreign_jpeg(rng, height, width, sampling, restart, tables=True):
    """(image, samples of the first component before clipping): random coefficients, coded as the standard says, by tables and blocks."""
    quant = rng.integers(1, 12, 64)
    parts = [b"\xff\xd8", b"\xff\xfe" + struct.pack(">H", 6) + b"note", b"\xff\xdb" + struct.pack(">HB", 67, 0) + bytes(quant.tolist())]
    if tables:
        for (kind, number), (lengths, symbols) in jpeg.STANDARD.items():
            parts.append(b"\xff\xc4" + struct.pack(">HB", 19 + len(symbols), kind << 4 | number) + lengths + symbols)
    if restart:
        parts.append(b"\xff\xdd" + struct.pack(">HH", 4, restart))
    n = len(sampling)
    parts.append(b"\xff\xc0" + struct.pack(">HBHHB", 8 + 3 * n, 8, height, width, n) + b"".join(bytes([k + 1, h << 4 | v, 0]) for k, (h, v) in enumerate(sampling)))
    parts.append(b"\xff\xda" + struct.pack(">HB", 6 + 2 * n, n) + b"".join(bytes([k + 1, 0x11 if k else 0]) for k in range(n)) + b"\0\x3f\0")
    mh, mv = max(h for h, _ in sampling), max(v for _, v in sampling)
    if n == 1:
        mh = mv = 1
        sampling = [(1, 1)]
    across, down = -(-width // (8 * mh)), -(-height // (8 * mv))
    first = np.zeros((down * sampling[0][1] * 8, across * sampling[0][0] * 8))
    codes = {k: _huffman(*v) for k, v in jpeg.STANDARD.items()}
    x = np.arange(8)
    basis = np.array([[(np.sqrt(1 / 8) if k == 0 else 0.5) * np.cos((2 * i + 1) * k * np.pi / 16) for i in x] for k in x])
    bits, last, marks = "", [0] * n, 0
    for unit in range(across * down):
        if restart and unit and unit % restart == 0:
            parts += [_scan_bytes(bits), bytes([0xFF, 0xD0 + marks % 8])]
            bits, last, marks = "", [0] * n, marks + 1
        for k, (h, v) in enumerate(sampling):
            dc, ac = codes[0, min(k, 1)], codes[1, min(k, 1)]
            for dy in range(v):
                for dx in range(h):
                    z = np.zeros(64, np.int64)
                    z[0] = rng.integers(-60, 60)
                    at = rng.choice(np.arange(1, 64), rng.integers(0, 12), replace=False)
                    z[at] = rng.integers(-9, 10, len(at))
                    s, more = _signed_bits(int(z[0]) - last[k])
                    last[k] = int(z[0])
                    bits += dc[s] + more
                    run = 0
                    ends = np.flatnonzero(z[1:])
                    for c in z[1 : (ends[-1] + 2 if len(ends) else 1)].tolist():
                        if c == 0:
                            run += 1
                            continue
                        while run > 15:
                            bits += ac[0xF0]
                            run -= 16
                        s, more = _signed_bits(c)
                        bits += ac[run << 4 | s] + more
                        run = 0
                    if not len(ends) or ends[-1] + 1 < 63:
                        bits += ac[0]
                    if k == 0:
                        f = np.zeros(64)
                        for q, place in enumerate(jpeg.ZIGZAG):
                            f[place] = z[q] * quant[q]
                        y0, x0 = (unit // across * v + dy) * 8, (unit % across * h + dx) * 8
                        first[y0 : y0 + 8, x0 : x0 + 8] = np.einsum("uy,uv,vx->yx", basis, f.reshape(8, 8), basis) + 128
    parts += [_scan_bytes(bits), b"\xff\xd9"]
    return b"".join(parts), first[:height, :width]


@pytest.mark.parametrize("sampling,restart,tables", [([(1, 1)], 0, True), ([(2, 2), (1, 1), (1, 1)], 3, False), ([(2, 1), (1, 1), (1, 1)], 0, True), ([(1, 1)] * 3, 1, True)])
def test_baseline_frames_of_other_writers(sampling, restart, tables):
    image, want = _foreign_jpeg(np.random.default_rng(len(sampling) + restart), 37, 50, sampling, restart, tables)
    assert np.abs(jpeg.decode(image).astype(int) - np.clip(want, 0, 255)).max() <= 0.51
    with pytest.raises(ValueError):
        jpeg.decode(image[: len(image) // 2])


@pytest.mark.parametrize("predictor", range(1, 8))
def test_lossless_frames_of_other_writers(predictor):
    rng = np.random.default_rng(predictor)
    s = rng.integers(0, 256, (9, 13))
    bits, codes = "", _huffman(bytes([0, 0, 0, 9] + [0] * 12), bytes(range(9)))
    for y in range(9):
        for x in range(13):
            a, b, c = (int(s[y, x - 1]) if x else 0, int(s[y - 1, x]) if y else 0, int(s[y - 1, x - 1]) if x and y else 0)
            p = 128 if x == y == 0 else a if y == 0 else b if x == 0 else [a, b, c, a + b - c, a + ((b - c) >> 1), b + ((a - c) >> 1), (a + b) >> 1][predictor - 1]
            d = (int(s[y, x]) - p + 32768) % 65536 - 32768
            n, more = _signed_bits(d)
            if n > 8:  # beyond this test's table
                s[y, x] = max(0, min(255, p))
                n, more = _signed_bits(int(s[y, x]) - p)
                if n > 8:
                    pytest.skip("a difference beyond the table")
            bits += codes[n] + more
    image = b"\xff\xd8\xff\xc4" + struct.pack(">HB", 19 + 9, 0) + bytes([0, 0, 0, 9] + [0] * 12) + bytes(range(9)) + b"\xff\xc3" + struct.pack(">HBHHBBBB", 11, 8, 9, 13, 1, 7, 0x11, 0)
    image += b"\xff\xda" + struct.pack(">HBBBBBB", 8, 1, 7, 0, predictor, 0, 0) + _scan_bytes(bits) + b"\xff\xd9"
    assert (jpeg.decode(image) == s).all()


def test_files_of_other_writers(spark):
    """Sound beside pictures, an index that counts from the file's start or none, no payload; and images by the JVM's own encoder."""
    rng = np.random.default_rng(0)
    made = [_foreign_jpeg(rng, 24, 32, [(1, 1)], 0, False) for _ in range(3)]
    chunk = media._chunk
    strh = lambda kind: chunk(b"strh", kind + b"\0" * 52)
    head = chunk(b"LIST", b"hdrl" + chunk(b"avih", struct.pack("<I", 40_000) + b"\0" * 52) + chunk(b"LIST", b"strl" + strh(b"auds")) + chunk(b"LIST", b"strl" + strh(b"vids")))
    body, entries = b"movi", []
    for image, _ in made:
        for name, data in ((b"00wb", b"sound"), (b"01dc", image)):
            entries.append((name, 0x10, len(body), len(data)))
            body += chunk(name, data)
    for base in (0, 12 + len(head) + 8, None):
        index = b"" if base is None else chunk(b"idx1", b"".join(struct.pack("<4sIII", n, f, base + o, s) for n, f, o, s in entries))
        inside = b"AVI " + head + chunk(b"LIST", body) + index
        file = b"RIFF" + struct.pack("<I", len(inside)) + inside
        length, rate, images = media.parse_avi(file)
        assert length is None and rate == 25 and images == [i for i, _ in made]
        row = media.read_media(spark.createDataFrame([(bytearray(file),), (None,)], "media binary")).collect()
        assert row[0].payload is None and row[0].feature.startswith("frames=3;") and row[0].clips[-1].end_s == 3 / 25 and row[1].feature is None
    jvm = spark._jvm
    try:
        picture = jvm.java.awt.image.BufferedImage(40, 24, 10)  # gray
        for y in range(24):
            for x in range(40):
                picture.getRaster().setSample(x, y, 0, (x * 5 + y * 3) % 256 if x > 20 else 200)
        out = jvm.java.io.ByteArrayOutputStream()
        wrote = jvm.javax.imageio.ImageIO.write(picture, "jpg", out)
        raw = bytes(out.toByteArray())
        back = jvm.javax.imageio.ImageIO.read(jvm.java.io.ByteArrayInputStream(bytearray(raw))).getRaster()
        want = np.array([[back.getSample(x, y, 0) for x in range(40)] for y in range(24)])
    except Exception:  # noqa: BLE001  a JVM without picture support
        wrote = False
    if wrote:
        assert np.abs(jpeg.decode(raw).astype(int) - want).max() <= 2


def test_media_keeps_the_columns_of_its_user(spark, odd):
    clash = odd.withColumn("payload", F.lit(1)).withColumn("media", F.lit(2)).withColumn("clips", F.lit(3)).withColumn("a.b", F.lit(4))
    out = media.read_media(media.to_media(clash))
    assert out.where("`a.b` = 4").count() == 15 and out.where("octet_length(payload) % 64 = 0 and size(clips) > 0").count() == 15
    assert media.read_media(media.to_media(clash.limit(0))).count() == 0


# 6


def _fingerprint(t):
    w = re.findall(WORD, lower(t))
    shingles = [" ".join(w[k : k + 3]) for k in range(len(w) - 2)] if len(w) >= 3 else [" ".join(w)] if w else []
    h = [xxhash.xxh64_intdigest(s.encode(), 42) for s in shingles]
    return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))


def _components(values, radius=2):
    v, forest = np.array(values, np.uint64), simhash._Forest(len(values))
    for i in range(len(v)):
        for j in np.flatnonzero(np.bitwise_count(v[i + 1 :] ^ v[i]) <= radius) + i + 1:
            forest.join(i, int(j))
    return [forest.root(i) for i in range(len(v))]


def test_op6(spark, sf, odd_dir):
    for d in (sf, odd_dir):
        docs = sorted(((i, t) for i, t in texts(spark, d)), key=lambda r: (r[0] is None, r[0] or 0))
        prints = [_fingerprint(t) for _, t in docs]
        roots = _components(prints)
        want = collections.Counter((i, f"{p:016x}", docs[r][0]) for (i, _), p, r in zip(docs, prints, roots))
        assert collections.Counter(map(tuple, simhash.op6_simhash(spark, d).collect())) == want


def test_masks_meet_every_linked_pair():
    rng, all_masks = np.random.default_rng(0), simhash.masks()
    for _ in range(2000):
        flip = sum(1 << int(b) for b in rng.choice(64, 2, replace=False))
        assert any(flip & m == 0 for m in all_masks)


def test_clusters_and_chains(spark):
    rng = np.random.default_rng(2)
    values = []
    for _ in range(3):  # large groups of fingerprints around a few centres, and chains
        centre = int(rng.integers(0, 2**63))
        values += [centre ^ sum(1 << int(b) for b in rng.choice(12, rng.integers(0, 4), replace=False)) for _ in range(400)]
        for k in range(20):
            values.append(centre ^ ((1 << k) - 1) << 40)
    values = sorted(set(values))
    df = spark.createDataFrame([(int(np.uint64(v).astype(np.int64)), i) for i, v in enumerate(values)], "fp long, node long")
    edges = simhash.links(df)[0]
    forest = simhash._Forest(len(values))
    for r in edges.collect():
        assert bin(values[r.a] ^ values[r.b]).count("1") <= 2
        forest.join(r.a, r.b)
    want = _components(values)
    assert [forest.root(i) for i in range(len(values))] == want
    named = {r.node: r.root for r in simhash.components(edges).collect()}
    assert [named.get(i, i) for i in range(len(values))] == want


def _dense(rng, n, free):
    """n fingerprints that differ in the `free` bits only, which all lie under one key."""
    m = simhash.masks()[0]
    places = [b for b in range(64) if not m >> b & 1][:free]
    base = int(rng.integers(0, 2**62)) & m
    return [base | sum(1 << b for k, b in enumerate(places) if v >> k & 1) for v in rng.choice(1 << free, n, replace=False)]


@pytest.mark.parametrize("most", [20, 300])
def test_large_groups_are_told_apart_by_longer_keys(spark, most):
    rng = np.random.default_rng(5)
    values = sorted({*_dense(rng, 900, 20), *_dense(rng, 200, 11), *(int(x) for x in rng.integers(0, 2**62, 50))})
    df = spark.createDataFrame([(v, i) for i, v in enumerate(values)], "fp long, node long")
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", 128)
    try:
        edges, tables = simhash.links(df, most=most)
        forest = simhash._Forest(len(values))
        for r in edges.collect():
            assert bin(values[r.a] ^ values[r.b]).count("1") <= 2
            forest.join(r.a, r.b)
    finally:
        spark.conf.unset("spark.sql.execution.arrow.maxRecordsPerBatch")
    assert [forest.root(i) for i in range(len(values))] == _components(values) and len(tables) > 2
    pivots = spark.read.parquet(tables[0]).collect()  # the table that was made once
    refs = simhash.references()
    assert len(pivots) == len(values) and all(list(r.pivots) == [bin(r.fp ^ int(x)).count("1") for x in refs] for r in pivots)


def test_a_worker_never_holds_more_than_the_limit_and_a_batch():
    """A million fingerprints under one key, in Arrow batches of 10,000: all pass through, none is compared."""
    n, most = 1_000_000, simhash.MOST
    fp = np.arange(n)

    def batches():
        for at in range(0, n, 10_000):
            part = fp[at : at + 10_000]
            rows = np.zeros((len(part), simhash.REFERENCES), np.uint8)
            yield pa.RecordBatch.from_arrays([pa.array(np.zeros(len(part), np.int32)), pa.array(np.zeros(len(part), np.int64)), pa.array(part), pa.array(part), pa.array([r.tobytes() for r in rows], pa.binary())], names=["table", "key", "fp", "node", "pivots"])

    seen = np.zeros(n, bool)
    for b in simhash._compare(batches(), 2, most):
        assert b.num_rows <= most + 10_000 and b.column(0).null_count == b.num_rows
        seen[b.column(4).to_numpy()] = True
    assert seen.all()


def test_simhash_keeps_the_columns_of_its_user(spark, odd):
    clash = odd.withColumn("fp", F.lit("x")).withColumn("node", F.lit(1)).withColumn("row", F.lit(2)).withColumn("table", F.lit(3)).withColumn("a.b", F.lit(4))
    out = simhash.near_duplicates(clash)
    assert out.columns == ["doc_id", "lang", "source", "n_chars", "node", "row", "table", "a.b", "fp", "component_id"] and out.where("node = 1 and row = 2 and table = 3 and `a.b` = 4").count() == 15
    assert simhash.near_duplicates(clash.limit(0)).count() == 0


# 7


def test_op7(spark, sf):
    rows = collections.defaultdict(list)
    for r in spark.read.parquet(f"{sf}/conversations.parquet").collect():
        rows[r.conv_id].append((r.turn, r.role, r.text or ""))
    said = "\\### Assistant: </turn> ok"
    rows[-7] = [(0, "user", said), (1, "assistant", said)]
    got = {r.conv_id: r for r in chat.op7_chat(spark, sf).collect()}
    assert set(got) == set(rows)
    for c, turns in rows.items():
        turns = [(role, text) for _, role, text in sorted(turns)]
        loss = "".join(t for role, t in turns if role == "assistant")
        want = (len(turns), hashlib.sha256("".join(f"{a}\n{b}\n" for a, b in turns).encode()).hexdigest(), len(loss), hashlib.sha256(loss.encode()).hexdigest(), len(chat.render(turns)))
        assert tuple(got[c])[1:6] == want and not got[c].rewrites


def test_odd_conversations(spark, tmp_path_factory):
    df = spark.createDataFrame([(None, 0, None, None), (1, 1, "assistant", None), (1, 0, "user", "a</turn>\n### x:\n"), (1, 1, "assistant", "<"), (1, None, "user", "z")], "conv_id long, turn long, role string, text string")
    d = write(tmp_path_factory, df, "conversations")
    got = {r.conv_id: r for r in chat.op7_chat(spark, d).collect()}
    assert set(got) == {None, 1, -7} and got[1].n_turns == 4 and got[1].loss_chars == 1 and got[None].n_turns == 1
    assert chat.op7_chat(spark, write(tmp_path_factory, df.limit(0), "conversations")).count() == 1


turns_strategy = st.lists(st.tuples(st.sampled_from(["assistant", "user", "a:b\n", ""]), st.lists(st.sampled_from(["\\", "###", "</turn>", "<", " ", ":", "\n", "a", "b", "é"]), max_size=6).map("".join)), min_size=1, max_size=20)


@settings(deadline=None, max_examples=200)
@given(turns_strategy)
def test_spans_of_a_black_box(turns):
    whole = chat.render(turns)
    assert chat.parse(whole) == turns
    spans = chat.Spans(chat.render)
    out = [spans.add(*t) for t in turns]
    assert "".join(o["piece"] for o in out) == whole and not any(o["rewrites"] for o in out)
    for (role, text), o in zip(turns, out):
        assert whole[o["start"] : o["end"]] == o["piece"]
        if role == "assistant":
            assert chat.unescape(whole[o["loss_start"] : o["loss_end"]]) == text


def test_rewriting_templates_are_flagged():
    spans = chat.Spans(lambda t: f"[{len(t)}]" + chat.render(t))
    assert all(spans.add("user", "x")["rewrites"] for _ in range(3))
    ends = chat.Spans(lambda t: "<s>" + chat.render(t))
    assert ends.add("user", "x")["start"] == 3


def test_templates_see_every_turn_before():
    turns = [(("system", "user", "assistant")[min(i, 1 + i % 2)], f"text {i}") for i in range(40)]
    assert chat.render(turns) == "".join(chat.render([t]) for t in turns)  # by_turn
    numbered = lambda ts: "".join(f"<{i}|{len(ts[0][1])}>" + chat.render([t]) for i, t in enumerate(ts, 1))
    spans = chat.Spans(numbered)
    out = [spans.add(*t) for t in turns]
    whole = numbered(turns)
    assert "".join(o["piece"] for o in out) == whole and not any(o["rewrites"] for o in out)
    assert all(whole[o["start"] : o["end"]] == o["piece"] for o in out)
    assert all(whole[o["loss_start"] : o["loss_end"]] == text for (role, text), o in zip(turns, out) if role == "assistant")
    late = chat.Spans(lambda ts: chat.render(ts[-12:]))
    assert [late.add(*t)["rewrites"] for t in turns] == [i >= 12 for i in range(40)]


def test_templates_that_break_their_word():
    numbered = lambda ts: "".join(f"<{i}>" + chat.render([t]) for i, t in enumerate(ts, 1))
    numbered.by_turn = True
    spans = chat.Spans(numbered)
    with pytest.raises(ValueError, match="by_turn"):
        [spans.add("user", "x") for _ in range(30)]
    dated = lambda ts: f"[{max(len(t) for _, t in ts) if ts else 0}]" + chat.render(ts)
    out = [s["rewrites"] for s in (lambda z: [z.add("user", "y" * n) for n in range(30)])(chat.Spans(dated))]
    assert out == [False, *[True] * 29]


# 8


def test_op8_learns_words_and_beginnings(spark, tmp_path_factory):
    random.seed(4)
    rows, labels = [], []
    for i in range(900):
        w = [f"w{random.randint(0, 400)}" for _ in range(40)]
        bad = i % 6 == 0
        if bad:
            w[random.randint(0, 39)] = random.choice(["nasty", f"vilest{random.randint(0, 999)}"])
        rows.append((i, " ".join(w), "en" if i % 2 else "fr", "s", 1))
        labels.append((i, 1, int(bad)))
    rows += [(5000, None, None, None, None), (5001, "", "en", None, 0)]
    d = write(tmp_path_factory, spark.createDataFrame(rows, SCHEMA))
    spark.createDataFrame(labels, "doc_id long, quality int, toxic int").write.parquet(f"{d}/labels.parquet")
    got = {r.doc_id: r for r in toxicity.op8_toxicity(spark, d).collect()}
    assert len(got) == 902 and all(0 <= r.score <= 1 and r.predicted == int(r.score >= 0.5) for r in got.values())
    assert all(r.held_out == (zlib.crc32(str(i).encode()) % 5 == 0) for i, r in got.items())
    held = [(r.predicted, labels[i][2]) for i, r in got.items() if r.held_out and i < 900]
    assert sum(p == y for p, y in held) / len(held) > 0.97
    assert toxicity.op8_toxicity(spark, d).where("doc_id < 50").orderBy("doc_id").collect() == [got[i] for i in range(50)]


def _slow_score(net, text):
    """The net by its definition: embeddings of words and beginnings added, each filter at each place, the highest value, one logistic unit."""
    w = re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", lower(text))
    raw = [x.encode() for x in w]
    bucket = lambda b, start=0: zlib.crc32(b, start) % toxicity.BUCKETS
    e = [sum((net.embed[bucket(b[:n], n)].astype(float) for n in toxicity.BEGINNINGS), net.embed[bucket(b)].astype(float)) for b in raw]
    e += [np.zeros(toxicity.DIM)] * max(toxicity.WIDTHS)
    h = []
    for width in toxicity.WIDTHS:
        f = net.filters[width].astype(float)
        for k in range(toxicity.FILTERS):
            # The padding behind a text is part of its windows.
            best = max(sum(float(e[i + j] @ f[j][:, k]) for j in range(width) if i + j < len(e)) for i in range(len(e)))
            h.append(max(0.0, best + float(net.shift[width][k])))
    z = float(np.dot(h, net.out.astype(float)) + net.bias)
    return 1 / (1 + np.exp(-np.clip(net.scale * (z + net.move), -30, 30)))


def test_op8_equals_a_slow_scorer(spark):
    d = "/root/testdata/sf0.01"
    docs = spark.read.parquet(f"{d}/documents.parquet")
    rows = toxicity.training_rows(docs, spark.read.parquet(f"{d}/labels.parquet"))
    net = toxicity.train([r[1] for r in rows], np.array([r[3] for r in rows]), [r[2] for r in rows], least_steps=150)
    clash = docs.where("doc_id < 120 and length(text) < 4000").withColumn("score", F.lit("x")).withColumn("lang_threshold", F.lit(1)).withColumn("a.b", F.lit(2))
    got = toxicity.score(clash.unionByName(clash.limit(1).withColumn("text", F.lit("")).withColumn("doc_id", F.lit(-1).cast("long"))), net)
    assert got.columns.count("score") == 1 and "a.b" in got.columns
    text = {r.doc_id: r.text for r in clash.collect()} | {-1: ""}
    for r in got.collect():
        assert r.score == pytest.approx(_slow_score(net, text[r.doc_id]), abs=2e-4) and r.predicted == int(r.score >= 0.5) and r.lang_predicted == int(r.score >= r.lang_threshold)


def test_op8_training_is_bounded_by_bytes(spark):
    docs = spark.createDataFrame([(i, "x" * (10_000 if i % 3 else 400_000), "en") for i in range(60)] + [(7, "later text", "en")], "doc_id long, text string, lang string")
    labels = spark.createDataFrame([(i, i % 2) for i in range(60)] + [(8, None)], "doc_id long, toxic int")
    rows = toxicity.training_rows(docs, labels, most_bytes=900_000)
    assert 850_000 < sum(len(r[1]) for r in rows) <= 900_000 and all(zlib.crc32(str(r[0]).encode()) % 5 for r in rows)
    assert rows == toxicity.training_rows(docs.repartition(7), labels, most_bytes=900_000) and len(toxicity.training_rows(docs, labels, most=5)) == 5


def test_op8_and_op7_on_empty_and_odd_tables(spark, tmp_path_factory, odd, sf):
    for df, n in ((odd, 15), (odd.limit(0), 0)):
        d = write(tmp_path_factory, df)
        spark.createDataFrame([(i, 1, i % 2) for i in (1, 2, 3, 4, 5, 7, 8, 9, 10, 11)], "doc_id long, quality int, toxic int").write.parquet(f"{d}/labels.parquet")
        assert toxicity.op8_toxicity(spark, d).count() == n
    talk = spark.createDataFrame([(1, 0, "user", "y" * 3_000_000), (1, 1, "assistant", "z " * 700_000), (1, 1, "assistant", "z " * 700_000)], "conv_id long, turn long, role string, text string").withColumn("piece", F.lit(1))
    one = chat.digests(chat.read_formatted(chat.format_turns(talk))).first()
    assert (one.n_turns, one.loss_chars) == (3, 2_800_000)


def test_op8_without_labels(spark, tmp_path_factory, odd):
    d = write(tmp_path_factory, odd)
    spark.createDataFrame([], "doc_id long, quality int, toxic int").write.parquet(f"{d}/labels.parquet")
    assert {r.score for r in toxicity.op8_toxicity(spark, d).collect()} == {0.0}


# 9


def _windows_gone(docs):
    """(doc_id, words, removed, digest) by looking at every window."""
    split = [(i, re.findall(WORD, t)) for i, t in docs]
    key = lambda i: (i is None, i or 0)
    first = {}
    for i, w in split:
        for k in range(len(w) - 49):
            g = tuple(w[k : k + 50])
            first[g] = min(first.get(g, key(i)), key(i))
    out = collections.Counter()
    for i, w in split:
        gone = [False] * len(w)
        for k in range(len(w) - 49):
            if first[tuple(w[k : k + 50])] < key(i):
                gone[k : k + 50] = [True] * 50
        kept = [x for x, g in zip(w, gone) if not g]
        out[(i, len(w), sum(gone), hashlib.sha256(" ".join(kept).encode()).hexdigest())] += 1
    return out


def test_op9(spark, sf, odd_dir):
    for d in (sf, odd_dir):
        assert collections.Counter(map(tuple, substrings.op9_substrings(spark, d).collect())) == _windows_gone(texts(spark, d))


@pytest.mark.parametrize("seed", range(4))
def test_op9_on_spliced_texts(spark, tmp_path_factory, seed):
    """Passages of 45 to 60 words at any offset, repeats inside documents, few distinct words."""
    rng = random.Random(seed)
    passages = [[f"{p}x{rng.randint(0, 5 if p % 2 else 5000)}" for _ in range(rng.randint(45, 120))] for p in range(6)]
    docs = []
    for i in range(60):
        w = []
        for _ in range(rng.randint(0, 6)):
            w += [f"u{rng.randint(0, 10**6)}" for _ in range(rng.randint(0, 30))] + rng.choice(passages)[rng.randint(0, 4) :]
        docs.append((i, " ".join(w), "en", "s", 0))
    d = write(tmp_path_factory, spark.createDataFrame(docs, SCHEMA).repartition(3))
    assert collections.Counter(map(tuple, substrings.op9_substrings(spark, d).collect())) == _windows_gone([r[:2] for r in docs])


def test_word_digests_do_not_depend_on_flushes(spark, sf):
    words = [w for _, t in texts(spark, sf) for w in t.encode().split()]
    whole = substrings.word_digests(words)
    assert (np.concatenate([substrings.word_digests(words[:777]), substrings.word_digests(words[777:])]) == whole).all() and len(set(whole.tolist())) == len(set(words))


def _dedup(spark, docs, **how):
    df = spark.createDataFrame(docs, "doc_id long, text string").repartition(3)
    return collections.Counter(map(tuple, substrings.dedup(df, **how).select("doc_id", "n_words", "n_removed", "kept_sha256").collect()))


def test_op9_where_rolling_digests_collide(spark):
    """49 equal words and one that differs from its partner in a way that sums modulo 2 ** 64 do not see."""
    word = "".join("ab"[bin(i).count("1") % 2] for i in range(2048))
    same = [f"s{i}" for i in range(49)]
    docs = [(1, " ".join([*same, word])), (2, " ".join([*same, word.translate(str.maketrans("ab", "ba"))])), (3, " ".join([*same, word]))]
    assert len(set(substrings.word_digests([w.encode() for w in docs[0][1].split() + docs[1][1].split()]).tolist())) <= 51
    assert _dedup(spark, docs) == _windows_gone(docs)


def test_op9_with_forced_collisions_slices_and_chunks(spark, monkeypatch):
    """Rolling digests of 3 bits propose nearly everything; texts in chunks of 300 bytes, small flushes, parts cut into 5 slices."""
    rng = random.Random(7)
    passages = [[f"{p}x{rng.randint(0, 3000)}" for _ in range(rng.randint(50, 90))] for p in range(5)]
    docs = [(i // 2 if i % 7 == 0 else i, " ".join(w for _ in range(rng.randint(1, 4)) for w in [f"u{rng.randint(0, 10**6)}" for _ in range(rng.randint(0, 30))] + rng.choice(passages)[rng.randint(0, 3) :])) for i in range(50)]
    docs += [(None, " ".join(passages[0])), (None, " ".join(passages[0]) + " x"), (1 << 40, "a " * 3000)]
    want = _windows_gone(docs)
    weak = substrings.proposals
    assert _dedup(spark, docs, parts=3, cuts=5) == want
    flush, here = substrings._Flush(), []
    monkeypatch.setattr(substrings, "proposals", lambda words, size=substrings.BLOCK: weak(words, size) & np.uint64(0x700000007))
    monkeypatch.setattr(substrings, "_CHUNK", 300)
    flushes = []
    for k, (i, t) in enumerate(docs):
        for first, words in substrings.word_lists(t.encode(), substrings.BLOCK):
            flush.add(substrings.LAST + k if i is None else i, k, first, len(words), words, len(words))
        if k % 9 == 8 or k == len(docs) - 1:
            flushes.append(flush)
            flush = substrings._Flush()
    rows = [r for n, f in enumerate(flushes) for r in substrings._probe(f, 1, n).to_pylist()]
    batch = [pa.RecordBatch.from_pylist(rows, schema=substrings._batch([(0, 0, b"", b"", b"", b"", b"", b"")]).schema)]
    spans = collections.defaultdict(list)
    for b in substrings._gather(iter(batch), substrings.SHORT, substrings._meets):
        for r in b.to_pylist():
            spans[r["tag"]].append((r["lo"], r["hi"]))
    for k, (i, t) in enumerate(docs):
        for first, words in substrings.word_lists(t.encode(), substrings.WINDOW):
            near = np.array(spans[k], [("lo", "<i4"), ("hi", "<i4")])
            places, digests = substrings._wanted(near, first, words)
            if len(places):
                flush.add(substrings.LAST + k if i is None else i, k, first, len(places), (places, digests), len(places))
    rows = substrings._windows(flush, 1, 0).to_pylist()
    gone = collections.defaultdict(list)
    for b in substrings._gather(iter([pa.RecordBatch.from_pylist(rows, schema=batch[0].schema)]), substrings.LONG, substrings._later):
        for r in b.to_pylist():
            gone[r["tag"]].append(r["lo"] | r["hi"] << 32)
    got = collections.Counter((i, *substrings._without(t, gone[k])[:3]) for k, (i, t) in enumerate(docs))
    assert got == want


def test_op9_keeps_the_columns_of_its_user(spark, odd):
    clash = odd.withColumn("id", F.lit("x")).withColumn("tag", F.lit(1)).withColumn("spans", F.lit(2)).withColumn("row", F.lit(3)).withColumn("kept", F.lit(4)).withColumn("a.b", F.lit(5))
    out = substrings.dedup(clash)
    assert out.columns == ["doc_id", "lang", "source", "n_chars", "id", "tag", "spans", "row", "a.b", "n_words", "n_removed", "kept_sha256", "kept"] and out.where("id = 'x' and tag = 1 and spans = 2 and row = 3 and `a.b` = 5").count() == 15
    assert substrings.dedup(clash.limit(0)).count() == 0


# 10


def _measures(t):
    w = re.findall(WORD, t)
    g = [tuple(w[k : k + 8]) for k in range(len(w) - 7)]
    n = collections.Counter(g)
    covered = {k + j for k, x in enumerate(g) if n[x] > 1 for j in range(8)}
    lines = [line for line in t.split("\n") if re.search(WORD, line)]
    return len(w), sum(map(len, w)), sum(t.count(c) for c in "#*$%&|<>"), len(lines) - len(set(lines)), len(covered), len(w) < 20 or 100 * len(covered) > 30 * len(w)


def test_op10(spark, sf, odd_dir):
    for d in (sf, odd_dir):
        rows = quality.op10_quality(spark, d).collect()
        assert collections.Counter(tuple(r)[:7] for r in rows) == collections.Counter((i, *_measures(t)) for i, t in texts(spark, d))
        assert not any(r.kept and r.base_failed for r in rows)


def test_op10_sql_and_merge(spark, sf):
    con = duckdb.connect()
    con.execute(f"CREATE VIEW documents AS SELECT * FROM '{sf}/documents.parquet'")
    want = con.execute(quality.oracle()).df().sort_values("doc_id")
    got = quality.op10_quality(spark, sf).toPandas().sort_values("doc_id")
    assert got.values.tolist() == want[got.columns].values.tolist()
    m = quality.measures(spark.read.parquet(f"{sf}/documents.parquet"))
    a, b = quality.sketches(m.where("doc_id % 2 = 0")), quality.sketches(m.where("doc_id % 2 = 1"))
    rows = lambda df: sorted(map(tuple, df.select("lang", "source", "rule", "bucket", "n").collect()))
    assert rows(quality.merged(a.unionByName(b))) == rows(quality.sketches(m))


def test_op10_keeps_good_and_drops_junk(spark):
    d = "/root/testdata/sf0.01"
    lab = spark.read.parquet(f"{d}/labels.parquet")
    by = {(r.quality, r.kept): r["count"] for r in quality.op10_quality(spark, d).where("not base_failed").join(lab, "doc_id").groupBy("quality", "kept").count().collect()}
    assert by.get((1, False), 0) == 0 and by.get((0, True), 0) <= 0.05 * (by.get((0, False), 0) + 1)


def test_op10_junk_does_not_lift_its_own_threshold(spark):
    """30 of 100 documents of a source are junk of one kind; a group whose documents all have many symbols keeps them."""
    w = [f"w{i}" for i in range(60)]
    junk = {
        "symbols": " ".join(f"{x}#*#" for x in w), "lines": "\n".join(f"{x}\na b\nc d" for x in w), "stutters": " ".join(f"{x} {x}" for x in w),
    }
    rows = [(1000 * k + i, text if i < 30 else " ".join(w), "en", name) for k, (name, text) in enumerate(junk.items()) for i in range(100)]
    rows += [(9000 + i, " ".join(x + "#" * (j % 10 < 2 + i % 3) for j, x in enumerate(w)), "en", "code") for i in range(100)]
    found = quality.verdicts(spark.createDataFrame(rows, "doc_id long, text string, lang string, source string")).where("not base_failed").select("doc_id", "source", "kept").collect()
    assert len(found) == 400
    assert all(r.kept == (r.source == "code" or r.doc_id % 1000 >= 30) for r in found)
