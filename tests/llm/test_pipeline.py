"""The stages of the pipeline against brute-force versions, each on its own input."""

import collections
import random
import re
import zlib

import numpy as np
from dpcorpus import _tokenizer_assets
import pytest
from tokenizers import Tokenizer

import corpus_pipeline as cp
from dpcorpus.llm import packing, quality_pu
from dpcorpus.llm.common import Scratch
from tests.llm.test_small import components, low

SF = "/root/testdata/sf0.001"


def test_stages(spark):
    work = Scratch(spark, "test-pipeline")
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    kept = [docs]
    for k, (name, stage) in enumerate(cp.STAGES):
        kept.append(work.save(stage(spark, kept[-1], SF), f"{k}-{name}"))
    for df in kept[1:-1]:
        assert df.columns == docs.columns
    rows = [{r["doc_id"]: r["text"] for r in df.select("doc_id", "text").collect()} for df in kept[:-1]]

    scored = quality_pu.score(docs, quality_pu.fit(docs, spark.read.parquet(f"{SF}/labels.parquet")))
    assert set(rows[1]) == {r["doc_id"] for r in scored.where("predicted = 1").collect()}

    key = lambda x: low(x).strip(" \t\n\x0b\f\r")
    seen = collections.Counter(k for t in rows[1].values() for k in {key(x) for x in (t or "").split("\n")})
    assert rows[2] == {d: "\n".join(x for x in (t or "").split("\n") if not key(x) or seen[key(x)] < 10) for d, t in rows[1].items()}

    groups = {d: c for d, _, c in components(list(rows[2].items()))}
    assert set(rows[3]) == {d for d, c in groups.items() if d == c}

    words = lambda t: re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", low(t))
    items = [words(r["text"]) for r in spark.read.parquet(f"{SF}/benchmark.parquet").collect()]
    windows = {tuple(w[s : s + 10]) for w in items if w for s in range(max(1, len(w) - 9))}
    bad = {d for d, t in rows[3].items() for n in {len(x) for x in windows} for w in [words(t)] if any(tuple(w[s : s + n]) in windows for s in range(len(w) - n + 1))}
    assert set(rows[4]) == set(rows[3]) - bad

    check_packed(kept[-1].collect(), list(rows[4].items()))


def check_packed(out, docs):
    """Every piece with its place, its ids' checksum and a gapless place in a sequence, against the library."""
    path = _tokenizer_assets.path("byte_bpe_50k.json")
    library, want = Tokenizer.from_file(path), []
    for d, t in docs:
        ids = [*library.encode(t or "", add_special_tokens=False).ids, 0]
        want += [(d, k, a, n, zlib.crc32(np.array(ids[a : a + n], "<u4").tobytes())) for k, (a, n) in enumerate(packing.cuts(len(ids), 2048))]
    assert sorted(((r["doc_id"], r["piece"], r["start"], r["length"], r["ids_crc32"]) for r in out), key=repr) == sorted(want, key=repr)
    bins = collections.defaultdict(list)
    for r in out:
        bins[r["sequence_id"]].append((r["offset"], r["length"]))
    for x in bins.values():
        ends = [0, *[a + n for a, n in sorted(x)]]
        assert [a for a, _ in sorted(x)] == ends[:-1] and ends[-1] <= 2048
    assert len(bins) <= -(-sum(n for *_, n, _ in want) // 2048) + 2


SCHEMA = "doc_id bigint, text string, score string, predicted string, n_lines int, n_dropped int, t1 string, row string, sig int, words string"


def test_awkward_rows_through_all_stages(spark, tmp_path):
    """Nulls, empty texts, repeated rows, no n_chars, and columns named as the operators' own."""
    rng = random.Random(4)
    say = lambda: " ".join(rng.choice("river stone light over under field water hill".split()) + rng.choice(["", "s", "."]) for _ in range(80))
    rows = [(i, say() + "\nshared line") for i in range(30)]
    rows += [(100, None), (101, ""), (None, say()), (103, rows[0][1]), (3, rows[3][1]), (104, say() + " q w e r t y u i o p")]
    docs = spark.createDataFrame([(d, t, "s", "p", 5, 6, "t", "r", 9, "w") for d, t in rows], SCHEMA)
    docs.write.parquet(f"{tmp_path}/documents.parquet")
    spark.createDataFrame([(i, 1, 0) for i in range(30)], "doc_id bigint, quality int, toxic int").write.parquet(f"{tmp_path}/labels.parquet")
    spark.createDataFrame([(1, "q w e r t y u i o p")], "item_id bigint, text string").write.parquet(f"{tmp_path}/benchmark.parquet")
    work, now = Scratch(spark, "awkward"), docs
    texts = []
    for k, (name, stage) in enumerate(cp.STAGES):
        now = work.save(stage(spark, now, str(tmp_path)), f"{k}-{name}")
        if k < 4:
            assert now.columns == docs.columns
            assert {tuple(r)[2:] for r in now.collect()} == {("s", "p", 5, 6, "t", "r", 9, "w")}
            texts.append(sorted(((r["doc_id"], r["text"]) for r in now.collect()), key=repr))
    cut = lambda t: "\n".join(x for x in (t or "").split("\n") if x != "shared line")
    assert texts[1] == sorted(((d, cut(t)) for d, t in texts[0]), key=repr)
    ids = [d for d, _ in texts[2]]
    assert 103 not in ids and len(ids) == len(set(ids)) and {d for d, _ in texts[1]} - {103} == set(ids)
    assert [x for x in texts[2] if x[0] != 104] == texts[3]
    check_packed(now.collect(), texts[3])


@pytest.mark.parametrize("labelled", [False, True])
def test_empty_tables_through_all_stages(spark, tmp_path, labelled):
    docs = spark.createDataFrame([], "doc_id bigint, text string, lang string, source string, n_chars bigint")
    docs.write.parquet(f"{tmp_path}/documents.parquet")
    spark.createDataFrame([(1, 1, 0)] if labelled else [], "doc_id bigint, quality int, toxic int").write.parquet(f"{tmp_path}/labels.parquet")
    spark.createDataFrame([], "item_id bigint, text string").write.parquet(f"{tmp_path}/benchmark.parquet")
    assert cp.run(spark, str(tmp_path)).collect() == []


def test_run_gives_the_last_stage(spark):
    assert set(cp.run(spark, SF).columns) == {"doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset"}
