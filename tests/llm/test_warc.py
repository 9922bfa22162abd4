import hashlib
import io

from chunkgraph.llm import warc
from chunkgraph.storage import scratch

from .helpers import clashing


def expected(rows):
    first = {}
    for i, _, html in rows:
        p = (html or "").encode()
        if len(p) >= 100 and i is not None:
            first[p] = min(i, first.get(p, i))
    out = []
    for i, _, html in rows:
        p = (html or "").encode()
        to = first.get(p)
        out.append((i, len(p), hashlib.sha256(p).hexdigest(), "response" if to is None or to == i else "revisit", None if to == i else to))
    return out


def test_round_trip_of_awkward_pages(spark):
    big = "é" * 400_000
    rows = [(5, "http://a/\nx", "x" * 100), (3, None, "x" * 100), (9, "u", "x" * 100), (1, "u", "x" * 99), (2, "u", "x" * 99), (4, "u", None), (6, "u", ""), (7, "u", big), (8, "u", big), (None, "u", big), (7, "u", big)]
    df = clashing(spark.createDataFrame(rows, "page_id long, url string, html string"))
    got = warc.warc_round_trip(df).select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to").collect()
    key = lambda r: tuple((v is not None, v) for v in r)
    assert sorted(map(tuple, got), key=key) == sorted(expected(rows), key=key)


def test_empty_table(spark):
    assert warc.warc_round_trip(spark.createDataFrame([], "page_id long, url string, html string")).count() == 0


def test_index_finds_each_record_in_one_frame(spark, small):
    pages = spark.read.parquet(f"{small}/pages.parquet")
    root = scratch(spark, "warc-test")
    index = warc.write_bundles(warc.with_revisits(pages), root).collect()
    html = {r.page_id: r.html for r in pages.collect()}
    readers = {}
    for r in index:
        bundle = readers.setdefault(r.bundle, warc.BundleReader(f"{root}/{r.bundle}"))
        fields, _, payload = bundle.record(r.frame, r.frame_offset)
        assert fields["WARC-Record-ID"] == r.record_id and len(fields["WARC-Date"]) == 20 and payload.decode() == html[r.page_id]


def test_bundle_is_plain_zstandard():
    import zstandard

    class Sink(io.BytesIO):
        def close(self):
            self.data = self.getvalue()

    sink = Sink()
    writer = warc.BundleWriter(sink, frame_bytes=300)
    records = [warc.encode_record(i, "u", b"p" * 200, 200, "d", None, f"<urn:x:{i}>", "2024-01-01T00:00:00Z") for i in range(5)]
    places = [writer.add(r) for r in records]
    writer.close()
    assert len({f for f, _ in places}) > 1
    with zstandard.ZstdDecompressor().stream_reader(io.BytesIO(sink.data), read_across_frames=True) as reader:
        assert reader.read() == b"".join(records)


def test_identifiers_tell_repeated_rows_apart(spark):
    rows = [(1, "u", "x" * 200)] * 3 + [(2, "u", "x" * 200)] * 2 + [(None, "u", "y")] * 2
    root = scratch(spark, "warc-test")
    index = warc.write_bundles(warc.with_revisits(spark.createDataFrame(rows, "page_id long, url string, html string")), root).collect()
    assert len({r.record_id for r in index}) == len(rows)
    read = warc.read_bundles(spark, root).collect()
    assert {r.record_id for r in read} == {r.record_id for r in index}
    assert sorted((r.page_id or 0, r.record_type, r.refers_to or 0) for r in read) == [(0, "response", 0)] * 2 + [(1, "response", 0)] * 3 + [(2, "revisit", 1)] * 2
