"""The pipeline, stage by stage, against a brute-force version, and on odd rows."""

import collections
import hashlib
import re

import duckdb
import numpy as np
from pyspark.sql import functions as F

import corpus_pipeline
from tidemark.llm import bpe, mixing, quality, simhash, substrings
from tests.llm.test_operators import WORD, _components, _fingerprint, _mix, _windows_gone, odd, tik  # noqa: F401


def test_stages_on_the_given_table(spark, sf, tmp_path):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    columns, at = docs.columns, {}
    for k, (name, stage) in enumerate(corpus_pipeline.STAGES):
        stage(spark, docs, sf).write.parquet(str(tmp_path / name))
        after = spark.read.parquet(str(tmp_path / name))
        at[name] = (docs, after)
        assert k == len(corpus_pipeline.STAGES) - 1 or after.columns == columns
        docs = after
    ids = lambda df: collections.Counter(r.doc_id for r in df.select("doc_id").collect())
    before, after = at["quality"]
    assert ids(after) == ids(quality.verdicts(before).where("kept"))
    before, after = at["near_duplicates"]
    rows = sorted((r.doc_id, r.text) for r in before.collect())
    roots = _components([_fingerprint(t) for _, t in rows])
    assert ids(after) == collections.Counter(rows[r][0] for r in set(roots))
    before, after = at["substrings"]
    want = {i: n - gone for i, n, gone, _ in _windows_gone([(r.doc_id, r.text) for r in before.collect()]) if n == 0 or gone < n}
    assert {r.doc_id: len(re.findall(WORD, r.text)) for r in after.collect()} == want
    assert after.where("n_chars <> length(text)").count() == before.where("n_chars <> length(text)").join(after, "doc_id").count()
    before, after = at["mix"]
    sizes = mixing.sized(spark, before)
    taken = {r.doc_id: r.copies for r in mixing.mixed(sizes).collect() if r.copies}
    assert ids(after) == collections.Counter(taken)
    before, after = at["tokens"]
    c = bpe.coder(bpe.tokenizer_json())
    have = collections.Counter((r.doc_id, bytes(r.ids)) for r in after.collect())
    assert have == collections.Counter((r.doc_id, c.ids(r.text)) for r in before.collect()) and after.where("not round_trip").count() == 0


def _targets(sizes):
    """Words by source, by resharing what full sources cannot take until none is above twice its size."""
    names = sorted(s for s in sizes if s is not None) + ([None] if None in sizes else [])
    weight = {s: (3, 1, 2)[k % 3] for k, s in enumerate(names)}
    left, open_, want = 1.5 * sum(sizes.values()), set(names), {}
    while open_:
        over = [s for s in open_ if left * weight[s] / sum(weight[x] for x in open_) >= 2 * sizes[s]]
        if not over:
            return want | {s: left * weight[s] / sum(weight[x] for x in open_) for s in open_}
        want |= {s: 2.0 * sizes[s] for s in over}
        left -= sum(want[s] for s in over)
        open_ -= set(over)
    return want


def _brute_run(sf, tik):
    """The whole pipeline on lists, nothing of the library's in it but the rules' SQL."""
    con = duckdb.connect()
    con.execute(f"CREATE VIEW documents AS SELECT * FROM '{sf}/documents.parquet'")
    good = {r[0] for r in con.execute(quality.oracle(columns="doc_id", where="kept")).fetchall()}
    docs = sorted(r for r in con.execute("SELECT doc_id, coalesce(text, ''), lang, source FROM documents").fetchall() if r[0] in good)
    roots = _components([_fingerprint(r[1]) for r in docs])
    docs = [docs[k] for k in sorted(set(roots))]
    first, split = {}, [re.findall(WORD, r[1]) for r in docs]
    for r, w in zip(docs, split):
        for k in range(len(w) - 49):
            first.setdefault(tuple(w[k : k + 50]), r[0])  # ids rise
    kept = []
    for r, w in zip(docs, split):
        gone = [False] * len(w)
        for k in range(len(w) - 49):
            if first[tuple(w[k : k + 50])] < r[0]:
                gone[k : k + 50] = [True] * 50
        if not w or not all(gone):
            pieces = re.findall(WORD + r"[\x20\x09-\x0D]*", r[1])
            kept.append((r[0], "".join(p for p, g in zip(pieces, gone) if not g) if any(gone) else r[1], *r[2:]))
    size = {r[0]: len(re.findall(WORD, r[1])) for r in kept}
    by = collections.defaultdict(dict)
    for r in kept:
        by[r[3]][r[0]] = size[r[0]]
    goal = _targets({s: sum(x.values()) for s, x in by.items()})
    taken = {i: w for s, x in by.items() for i, (_, w) in _mix(x, goal[s]).items()}
    out = collections.Counter()
    for i, text, lang, source in kept:
        ids = np.array(tik.encode_ordinary(text), "<u4")
        n = taken[i] // size[i] if size[i] else 1
        if n:
            out[i, lang, source, len(ids), hashlib.sha256(ids.tobytes()).hexdigest(), True] += n
    return out


def test_run_equals_brute_force(spark, sf, tik):  # noqa: F811
    out = corpus_pipeline.run(spark, sf)
    assert collections.Counter(map(tuple, out.select("doc_id", "lang", "source", "n_tokens", "ids_sha256", "round_trip").collect())) == _brute_run(sf, tik)


def test_rows_of_one_id_are_judged_by_their_texts(spark, sf):
    """Of rows of one id a copy goes and another text stays; of equal rows one stays; one of a group without ids stays."""
    words = lambda seed, n=60: " ".join(f"{seed}{i}" for i in range(n))
    rows = [(1, words("a")), (2, words("a")), (2, words("b")), (3, words("c")), (3, words("c")), (None, words("d")), (None, words("d")), (None, words("a")), (4, None), (5, "")]
    docs = spark.createDataFrame(rows, "doc_id long, text string").withColumn("k_h", F.lit("mine")).withColumn("fp", F.lit(1)).withColumn("h", F.lit(2))
    got = simhash.pipeline_near_duplicates(spark, docs, sf)
    assert got.columns == docs.columns and got.where("k_h <> 'mine' or fp <> 1 or h <> 2").count() == 0
    want = collections.Counter([(1, words("a")), (2, words("b")), (3, words("c")), (None, words("d")), (4, None)])
    assert collections.Counter((r.doc_id, r.text) for r in got.collect()) == want


def test_stages_on_very_long_texts(spark, sf):
    """A text of 3 MB beside short ones, in every stage."""
    long = " ".join(f"w{i}" for i in range(450_000))
    passage = " ".join(long.split(" ")[1000:1100])
    docs = spark.createDataFrame([(1, long, "en", "a", len(long)), (2, "head " + passage + " tail of other words", "en", "a", 9), (3, " ".join(f"x{i}" for i in range(40)), "en", "b", 9)], "doc_id long, text string, lang string, source string, n_chars long")
    for _, stage in corpus_pipeline.STAGES:
        docs = stage(spark, docs, sf)
    got = {r.doc_id: r for r in docs.collect()}
    assert set(got) >= {1} and all(r.round_trip for r in got.values())
    assert 2 not in got or got[2].n_tokens < 20


def test_odd_rows_pass_every_stage(spark, odd, sf):  # noqa: F811
    for f in (quality.pipeline_quality, simhash.pipeline_near_duplicates, substrings.pipeline_substrings, mixing.pipeline_mix):
        out = f(spark, odd, sf)
        assert out.columns == odd.columns and out.count() <= 30
        assert f(spark, odd.limit(0), sf).count() == 0
    extra = odd.withColumn("size", F.lit(1)).withColumn("copies", F.lit(2)).withColumn("kept", F.lit(True)).withColumn("component_id", F.lit(0)).withColumn("n_words", F.lit("x")).withColumn("id", F.lit(3)).withColumn("tag", F.lit("t")).withColumn("_m", F.lit(1)).withColumn("a.b", F.lit(1))
    for f in (quality.pipeline_quality, simhash.pipeline_near_duplicates, substrings.pipeline_substrings, mixing.pipeline_mix):
        got = f(spark, extra, sf)
        assert got.columns == extra.columns and got.count() == f(spark, odd, sf).count()
        assert got.where("size <> 1 or copies <> 2 or not kept or component_id <> 0 or n_words <> 'x' or id <> 3").count() == 0
    assert bpe.pipeline_encode(spark, odd, sf).where("round_trip").count() == 15
