import base64
import gzip
import hashlib
import re
from pathlib import Path

import corpus_pipeline
import pytest
from coupled_spark.llm.common import only_ids, without_ids
from coupled_spark.llm.warc import export_files, read_archive, write_archive


def b32(data: bytes) -> str:
    return base64.b32encode(hashlib.sha1(data).digest()).decode()


def pages(spark, rows):
    return spark.createDataFrame([(*r, "x") for r in rows], "page_id long, url string, html string, record_id string")


ROWS = [(3, "http://a/1", "<p>é</p>"), (1, "http://a/2", "<p>é</p>"), (2, None, None), (4, "http://b\r\nX: y", ""), (5, "u", "WARC/1.1\r\n\r\nfake" * 20), (6, "u", "z" * 5000), (7, "u", "z" * 5000), (8, "u", "y" * 5001), (8, "u", "y" * 5001), (None, "u", "z" * 5000)]


@pytest.mark.parametrize("chunk", [7, 1000, 1 << 16])
def test_round_trip(spark, chunk):
    got = [tuple(r) for r in read_archive(write_archive(pages(spark, ROWS), chunk_bytes=chunk)).collect()]
    first = {"<p>é</p>": 1, "": 2, "z" * 5000: 6}
    want = []
    for i, _, html in ROWS:
        data = (html or "").encode()
        refers = first.get(html or "")
        revisit = i is not None and refers is not None and refers != i
        want.append((i, len(data), b32(data), "revisit" if revisit else "response", refers if revisit else None))
    assert sorted(got, key=str) == sorted(want, key=str)


def test_small_payloads_stay_responses_and_chunks_are_bounded(spark):
    chunks = write_archive(pages(spark, ROWS), min_revisit_bytes=100, chunk_bytes=1000)
    got = {r.page_id: r.record_type for r in read_archive(chunks).collect()}
    assert got[3] == "response" and got[7] == "revisit"
    assert max(len(r.data) for r in chunks.collect()) < 1000 + 600
    assert read_archive(write_archive(pages(spark, []))).count() == 0


def test_exported_files_are_warc(spark, tmp_path):
    files = export_files(write_archive(pages(spark, ROWS), chunk_bytes=100), f"file://{tmp_path}", 2)
    data = b"".join(gzip.decompress(Path(f).read_bytes()) for f in files)
    lengths = 0
    while data:
        head, _, rest = data.partition(b"\r\n\r\n")
        assert head.startswith(b"WARC/1.1\r\n")
        n = int(re.search(rb"Content-Length: (\d+)", head)[1])
        body, data = rest[:n], rest[n + 4 :]
        assert rest[n : n + 4] == b"\r\n\r\n"
        if b"WARC-Type: response" in head:
            assert b32(body).encode() == re.search(rb"sha1:(\w+)", head)[1]
        lengths += 1
    assert lengths == len(ROWS)


def test_damage_is_found(spark):
    chunks = write_archive(pages(spark, [(1, "u", "abc" * 10)]), chunk_bytes=8)
    bad = chunks.selectExpr("record_key", "record_id", "chunk_no", "case when chunk_no = 1 then cast('XXXXXXXX' as binary) else data end as data", "running_digest", "last")
    with pytest.raises(Exception, match="damaged record"):
        read_archive(bad).collect()


def test_id_filters(spark):
    rows = spark.range(1000).selectExpr("id AS doc_id", "id % 7 AS x")
    ids = spark.range(0, 1000, 3).selectExpr("id AS doc_id")
    for bits in (1 << 27, 1):
        assert without_ids(rows, ids, max_filter_bits=bits).count() == 666
        assert only_ids(rows, ids, "doc_id", bits).join(ids, "doc_id").count() == 334


def test_pipeline_stages_take_effect(spark, docs_of, tmp_path):
    import random

    r = random.Random(5)
    say = lambda n: " ".join("".join(r.choice(["ka", "mo", "ti", "lu", "ne", "sa"]) for _ in range(r.randint(1, 4))) for _ in range(n))
    passage = say(150)
    base = say(120)
    rows = [(i, say(80)) for i in range(40)]
    rows += [(100, base), (101, base), (102, base + " kamo"), (103, say(30) + " " + passage + " " + say(30)), (104, say(30) + " " + passage + " " + say(30)), (105, None), (106, "123 456")]
    docs = docs_of(rows, clash=True)
    kept = docs
    seen = {}
    for name, stage in corpus_pipeline.STAGES:
        out = stage(spark, kept, "")
        path = str(tmp_path / name)
        out.write.parquet(path)
        kept = spark.read.parquet(path)
        seen[name] = kept
        if name != "packing":
            assert kept.columns == docs.columns
    ids = {name: {r.doc_id for r in df.select("doc_id").collect()} for name, df in seen.items()}
    assert ids["language_id"] == {i for i, t in rows} - {105, 106}
    assert ids["exact_dedup"] == ids["language_id"] - {100}
    assert ids["jaccard_join"] == ids["exact_dedup"] - {102}
    texts = {r.doc_id: r for r in seen["suffix_array_dedup"].collect()}
    assert passage not in texts[103].text and texts[103].n_chars == len(texts[103].text) and texts[7].text == dict(rows)[7]
    assert ids["packing"] == ids["jaccard_join"]


def test_empty_documents_run_through(spark, docs_of, tmp_path):
    docs_of([]).write.parquet(str(tmp_path / "documents.parquet"))
    assert corpus_pipeline.run(spark, str(tmp_path)).count() == 0
