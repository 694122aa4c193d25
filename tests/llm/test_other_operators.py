"""Vectors, archives, the pipeline and the registered queries."""

import hashlib
import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from pathgraph.llm import arc_to_warc, vector_search

SF = "/root/testdata/sf0.001"


def test_search_is_exact_on_small_tables(spark):
    rng = np.random.default_rng(1)
    x = rng.normal(size=(300, 8))
    x[40] = x[10]
    x[41] = 2 * x[10]
    rows = [(i, [float(v) for v in r]) for i, r in enumerate(x)]
    odd = [(900, None), (901, [0.0] * 8), (902, [float("nan")] * 8), (903, [1.0]), (None, [1.0] * 8), (904, [None] * 8), (905, [float("inf")] + [1.0] * 7)]
    table = spark.createDataFrame([*rows, *odd], "vec_id bigint, embedding array<double>")
    got = vector_search.search(table, F.col("vec_id") % 50 == 0).collect()
    ids = np.arange(300)
    want = vector_search.brute_force(ids, x, ids % 50 == 0)
    assert sorted((r.query_id, r.vec_id) for r in got) == sorted((a, b) for a, b, _ in want)
    assert all(r["rank"] in range(1, 6) for r in got)
    again = vector_search.search(table, F.col("vec_id") == 10).orderBy("rank").collect()
    assert [r.vec_id for r in again[:2]] == [40, 41] and again[0].score == pytest.approx(1)
    assert vector_search.search(table.limit(0), F.col("vec_id") == 10).count() == 0
    few = spark.createDataFrame([(0, [1.0, 0.0]), (1, [1.0, 0.0])], "vec_id bigint, embedding array<double>")
    assert [tuple(r)[:3] for r in vector_search.search(few, F.col("vec_id") == 0).collect()] == [(0, 1, 1)]


def test_traversal_order():
    rng = np.random.default_rng(2)
    a, b = rng.random(6), rng.random(7)
    index = vector_search.MultiIndex(np.zeros((6, 1)), np.zeros((7, 1)), rng.integers(0, 4, 42))
    order = np.argsort((a[:, None] + b[None, :]).ravel(), kind="stable")
    for enough in (1, 10, 30, 10_000):
        held = np.cumsum(index.entries[order])
        n = min(42, int((held < enough).sum()) + 1)
        assert set(np.flatnonzero(index.traverse(a, b, enough))) == set(order[:n])


def test_recall(spark):
    table = spark.read.parquet("/root/testdata/sf0.1/embeddings.parquet")
    got = {(r.query_id, r.vec_id) for r in vector_search.search(table, F.col("vec_id") % 50 == 0, least=1).collect()}
    rows = table.collect()
    ids, x = np.array([r.vec_id for r in rows]), np.array([r.embedding for r in rows], float)
    want = {(a, b) for a, b, _ in vector_search.brute_force(ids, x, ids % 50 == 0)}
    assert len(got & want) / len(want) >= 0.9


def test_vector_search_visits_little_of_clustered_vectors(spark):
    rng = np.random.default_rng(4)
    x = rng.normal(size=(40, 16))[rng.integers(0, 40, 4000)] + 0.2 * rng.normal(size=(4000, 16))
    ids = np.arange(4000)
    table = spark.createDataFrame([(int(i), v.tolist()) for i, v in zip(ids, x, strict=True)], "vec_id bigint, embedding array<double>")
    got = {(r.query_id, r.vec_id) for r in vector_search.search(table, F.col("vec_id") % 50 == 0, least=1).collect()}
    want = {(a, b) for a, b, _ in vector_search.brute_force(ids, x, ids % 50 == 0)}
    assert len(got & want) >= 0.9 * len(want)
    u = vector_search.unit(x)
    index = vector_search.MultiIndex(vector_search.codebook(u[:, :8], 64), vector_search.codebook(u[:, 8:], 64))
    index.fit_share(u, 5)
    assert index.share < 0.1


def test_runs_of_cells():
    first, parts = vector_search.runs(np.array([3, 4, 0, 25, 2, 9]), 10)
    assert first.tolist() == [0, 0, 0, 1, 4, 5] and parts.tolist() == [1, 1, 1, 3, 1, 1]


def test_arc_versions_and_lengths():
    for version in (1, 2):
        data = arc_to_warc.arc_file_header(version) + arc_to_warc.arc_record(version, "http://a b", "20200101000000", b"HTTP/1.1 200 OK\r\n\r\nx\n\ny") + arc_to_warc.arc_record(version, "u", "2019", b"raw")
        one, two = arc_to_warc.read_arc(data)
        assert one.version == version and one.fields["URL"] == "http://a%20b" and one.block.endswith(b"x\n\ny") and two.block == b"raw"
        warc = arc_to_warc.to_warc(one) + b"\r\n\r\n" + arc_to_warc.to_warc(one, ("7", "http://c d")) + b"\r\n\r\n" + arc_to_warc.to_warc(two) + b"\r\n\r\n"
        for size in (1, 7, 10_000):
            got = list(arc_to_warc.read_warc(warc[i : i + size] for i in range(0, len(warc), size)))
            assert [h["WARC-Type"] for h, _ in got] == ["response", "revisit", "resource"]
            assert got[0][1] == one.block and got[1][1] == b"HTTP/1.1 200 OK\r\n\r\n" and got[2][0]["WARC-Date"].startswith("2019-00")
    with pytest.raises(ValueError):
        list(arc_to_warc.read_arc(arc_to_warc.arc_file_header(1) + b"u 0 2020 t 99\nshort"))


def test_archive_round_trip(spark):
    big, small = "é\r\n\r\nWARC/1.1\r\n" * 30, "tiny"
    rows = [(5, "u", big), (3, "v w", big), (9, None, big), (1, "x", small), (2, "x", small), (4, None, None), (3, "v w", big), (None, "n", big), (6, "y", "")]
    got = arc_to_warc.archive_round_trip(spark.createDataFrame(rows, "page_id bigint, url string, html string")).collect()
    digest = lambda s: hashlib.sha256((s or "").encode()).hexdigest()
    want = []
    for i, _, h in rows:
        again = h == big and i is not None and i > 3
        want.append((str(i), len((h or "").encode()), digest(h), "revisit" if again else "response", 3 if again else None))
    assert sorted(map(str, want)) == sorted(str((str(r.page_id), *tuple(r)[1:])) for r in got)
    assert arc_to_warc.archive_round_trip(spark.createDataFrame([], "page_id bigint, url string, html string")).count() == 0


def test_pipeline_keeps_and_drops(spark):
    import corpus_pipeline
    from pathgraph.llm import decontaminate, secret_ledger, simhash_dedup

    docs = spark.read.parquet(f"{SF}/documents.parquet")
    bench = spark.read.parquet(f"{SF}/benchmark.parquet")
    out = corpus_pipeline.run(spark, SF).collect()
    got = {r.doc_id for r in out}
    texts = {r.doc_id: r.text for r in docs.collect()}
    heads = {r.component_id for r in simhash_dedup.near_duplicates(docs).collect()}
    dirty = {r.doc_id for r in decontaminate.contamination(docs, bench).where("contaminated").collect()}
    assert got == heads - dirty
    from tokenizers import Tokenizer

    from pathgraph.llm.common import environment_tokenizer

    library = Tokenizer.from_file(environment_tokenizer("word_bpe_49k.json"))
    for r in out:
        text, at, shown = texts[r.doc_id], 0, ""
        for a, b, _ in secret_ledger.find_spans(text):
            if b > at:
                shown += (text[at:a] + "[SECRET]") if a >= at else ""
                at = b
        assert r.ids == library.encode(shown + text[at:], add_special_tokens=False).ids and r.n_tokens == len(r.ids)


def test_queries_agree_with_sql(spark):
    import duckdb

    from pathgraph.llm.queries import ORACLE_SQL, QUERIES

    db = duckdb.connect()
    for name in ("documents", "pages", "benchmark", "conversations", "embeddings"):
        db.execute(f"CREATE VIEW {name} AS SELECT * FROM '{SF}/{name}.parquet'")
    for name, sql in ORACLE_SQL.items():
        r = db.execute(sql)
        cols = [c[0] for c in r.description]
        want = sorted(map(str, r.fetchall()))
        assert sorted(str(tuple(x[c] for c in cols)) for x in QUERIES[name](spark, SF).collect()) == want, name


def test_pipeline_on_odd_tables(spark, tmp_path):
    """Null and repeated ids, null and empty texts, no label at all, no row at all."""
    import corpus_pipeline

    prose = spark.read.parquet(f"{SF}/documents.parquet").where("lang = 'en' AND length(text) > 400").limit(3).collect()
    assert len({r.text for r in prose}) == 3
    rows = [(1, prose[0].text), (1, prose[1].text), (None, prose[2].text), (2, prose[0].text), (7, None), (8, ""), (8, "")]
    made = spark.createDataFrame([(i, t, None, "s", len(t or "")) for i, t in rows], "doc_id bigint, text string, lang string, source string, n_chars bigint")
    for name, table in (("some", made), ("none", made.limit(0))):
        table.coalesce(1).write.parquet(f"{tmp_path}/{name}/documents.parquet")
        spark.read.parquet(f"{SF}/benchmark.parquet").limit(0).write.parquet(f"{tmp_path}/{name}/benchmark.parquet")
    out = corpus_pipeline.run(spark, f"{tmp_path}/some").collect()
    # unlabelled: nothing is rejected; both texts under id 1 stay, the copy 2 goes, and of the empty texts the first
    assert sorted(str(r.doc_id) for r in out) == ["1", "1", "7", "None"] and all((r.n_tokens == 0) == (r.doc_id == 7) for r in out)
    assert corpus_pipeline.run(spark, f"{tmp_path}/none").count() == 0


def test_folder_of_arc_files(spark, tmp_path):
    """Plain and gzip files (one member a record), both versions, several records, bytes of no encoding."""
    import gzip

    blocks = [b"HTTP/1.1 200 OK\r\nA: b\r\n\r\n\xff\xfe\r\n\r\nWARC/1.1\r\n", b"no header \x00\xff", b"HTTP/1.0 404 No\r\n\r\n"]
    for version, packed in ((1, False), (2, True)):
        parts = [arc_to_warc.arc_file_header(version), *(arc_to_warc.arc_record(version, f"http://x/{version}/{i}", "20010203040506", b) for i, b in enumerate(blocks))]
        (tmp_path / f"v{version}.arc{'.gz' if packed else ''}").write_bytes(b"".join(map(gzip.compress, parts)) if packed else b"".join(parts))
    out = f"file://{tmp_path}/warc"
    arc_to_warc.convert_archives(spark, f"file://{tmp_path}", out)
    rows = arc_to_warc.read_archives(spark, out).collect()
    want = {(f"http://x/{v}/{i}", "resource" if i == 1 else "response", hashlib.sha256(arc_to_warc.split_http(b)[1]).hexdigest(), len(arc_to_warc.split_http(b)[1])) for v in (1, 2) for i, b in enumerate(blocks)}
    assert {(r.target, r.record_type, r.payload_digest, r.payload_bytes) for r in rows} == want and len({r.record_id for r in rows}) == 6
    files = spark.read.format("binaryFile").option("pathGlobFilter", "*.gz").load(out).collect()
    heads = [h for f in files for h, _ in arc_to_warc.read_warc(arc_to_warc._unzipped(bytes(f.content)))]
    assert sorted(h["WARC-Type"] for h in heads) == ["resource"] * 2 + ["response"] * 4 + ["warcinfo"] * 2
    assert {h["WARC-Date"] for h in heads if h["WARC-Type"] != "warcinfo"} == {"2001-02-03T04:05:06Z"}


def test_revisits_name_their_response(spark, tmp_path):
    rows = [(i, None if i == 2 else f"u {i}", "same " * 40, 1, "x") for i in (2, 5, 9)] + [(4, "w", "long " * 400_000, 1, "x")]
    path = f"file://{tmp_path}/own"
    pages = spark.createDataFrame(rows, "page_id bigint, url string, html string, digest int, refers_to string")
    arc_to_warc.write_archives(pages, path)
    got = {r.page: r for r in arc_to_warc.read_archives(spark, path).collect()}
    assert {p: r.refers_id for p, r in got.items()} == {"2": None, "4": None, "5": got["2"].record_id, "9": got["2"].record_id}
    assert got["4"].payload_bytes == 2_000_000 and got["9"].payload_bytes == 200


def test_each_record_is_a_gzip_member(spark, tmp_path):
    """A reader may start at any member; very long records and records of nothing come back, too."""
    import zlib

    rows = [(i, f"u{i}", t, 1, "x") for i, t in enumerate(["", None, "a" * 99, "b" * 200, "b" * 200, "é\r\n\r\nWARC/1.1\r\n" * 30, "long " * 3_600_000])]
    pages = spark.createDataFrame(rows, "page_id bigint, url string, html string, digest int, refers_to string")
    path, folder = f"file://{tmp_path}/own", f"file://{tmp_path}/arc"
    arc_to_warc.write_archives(pages, path)
    members = []
    for f in spark.read.format("binaryFile").option("pathGlobFilter", "part-*").load(path).collect():
        data = bytes(f.content)
        while data:
            machine = zlib.decompressobj(31)
            members.append(machine.decompress(data))
            assert machine.eof
            data = machine.unused_data
    starts = [m for m in members if m.startswith(b"WARC/1.1\r\n")]
    # the line ends of the one very long record stand alone
    assert [m for m in members if m not in starts] == [b"\r\n\r\n"] and sum(m.endswith(b"\r\n\r\n") and b"WARC-Type: warcinfo" not in m for m in starts) >= len(rows) - 1
    got = {int(r.page): r for r in arc_to_warc.read_archives(spark, path).collect()}
    assert {i: (r.payload_bytes, r.record_type) for i, r in got.items()} == {i: (len((t or "").encode()), "revisit" if i == 4 else "response") for i, _, t, *_ in rows}
    (tmp_path / "arc").mkdir()
    (tmp_path / "arc" / "a.arc").write_bytes(arc_to_warc.arc_file_header(1) + arc_to_warc.arc_record(1, "http://x", "20010203040506", b"\xff\x00"))
    for by_record in (False, True):
        out = f"file://{tmp_path}/out{by_record}"
        arc_to_warc.convert_archives(spark, folder, out, by_record=by_record)
        assert [(r.target, r.payload_bytes, r.record_type) for r in arc_to_warc.read_archives(spark, out).collect()] == [("http://x", 2, "resource")]


def test_gzip_members_in_any_number():
    import gzip

    parts = [b"", b"x", b"y" * 5_000_000, random.Random(1).randbytes(100_000), *[b"z%d" % i for i in range(2_000)]]
    data = b"".join(map(gzip.compress, parts))
    assert b"".join(arc_to_warc._unzipped(data, 1_000)) == b"".join(parts)
    for short in (len(data) - 1, 30_000):
        with pytest.raises(ValueError):
            list(arc_to_warc._unzipped(data[:short]))
