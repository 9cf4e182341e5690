import gzip
import io
import random
import zlib

from sketchpress.llm import catalog
from sketchpress.llm import warc_reader as W


def test_sql(same_as_sql, small):
    same_as_sql(catalog.op8_warc_reader, catalog.OP8_SQL, small)


def record(i, payload):
    """A response record whose payload is these very bytes."""
    return b"WARC/1.0\r\nWARC-Type: response\r\nX-Page-Id: %d\r\nContent-Length: %d\r\n\r\n" % (i, len(payload)) + payload + b"\r\n\r\n"


def gzipped(data, level=6):
    deflate = zlib.compressobj(level, zlib.DEFLATED, 31)
    return deflate.compress(data) + deflate.flush()


def members(rng, n):
    """Members whose payloads hold magic and chains of whole members, most in stored blocks."""
    out = []
    for i in range(n):
        inner = b"".join(gzipped(record(1000 + i, b"inner" * rng.randrange(60)), rng.choice([0, 6])) for _ in range(rng.randrange(4)))
        payload = b"page %d " % i + inner + W._MAGIC * rng.randrange(3) + bytes(rng.randrange(1, 800)) + inner
        out.append(gzipped(record(i, payload), 0 if i % 3 else 6))
    return out


def split_read(data, split):
    file, size = io.BytesIO(data), len(data)
    ranges = [(s, s + split, *W.chain(file, size, s, s + split)) for s in range(0, size, split)]
    return [(o, n, h["x-page-id"], p) for s, e in W.true_starts(ranges, lambda s, e: W.chain(file, size, s, e)) for o, n, h, p in W.scan_range(file, size, s, e)]


def test_every_split_gives_each_record_once():
    rng = random.Random(7)
    parts = members(rng, 30)
    data = b"".join(parts)
    assert data.count(W._MAGIC) > 2 * len(parts)
    offsets = [sum(map(len, parts[:i])) for i in range(len(parts))]
    whole = split_read(data, len(data))
    assert [(o, h) for o, _, h, _ in whole] == [(o, str(i)) for i, o in enumerate(offsets)]
    for split in (3, 50, 97, 400, 1000, 4096, 12132):
        assert split_read(data, split) == whole


def test_what_is_not_a_member_is_skipped():
    rng = random.Random(8)
    a, b, c = (gzipped(record(i, b"x" * 500)) for i in range(3))
    data = b"junk" + a + W._MAGIC + bytes(200) + b[:-9] + b"\x00" * 50 + gzipped(b"no record") + c + b"\x00" * 20
    assert [h for _, _, h, _ in split_read(data, len(data))] == ["0", "2"]
    for split in (7, 100, 333):
        assert [h for _, _, h, _ in split_read(data, split)] == ["0", "2"]


def test_records_of_one_member_are_read_in_pieces():
    rng = random.Random(9)
    sizes = [0, 1, W._STEP - 1, W._STEP, 3 * W._STEP + 7, 5]
    payloads = [rng.randbytes(n) for n in sizes]
    data = gzipped(b"".join(record(i, p) for i, p in enumerate(payloads)))
    assert [(n, p) for _, n, _, p in split_read(data, 1000)] == [*enumerate(payloads)]


def test_round_trip_and_edge_files(spark, tmp_path):
    rows = [(1, "http://a/ b%20\n", "<p>é\r\n\r\n</p>"), (2, None, ""), (None, "u", None), (3, "u", "x" * 3_000_000), (3, "u", "same"), (3, "u", "same")]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string").repartition(3)
    folder = f"file://{tmp_path}/w"
    assert W.write_pages(pages, folder) == 6
    key = lambda x: sorted(map(repr, x))
    for split in (1000, 1 << 20):
        assert key(tuple(r) for r in W.pages_of(W.read_warc(spark, folder, split)).collect()) == key(rows)
    (tmp_path / "w/empty.warc.gz").write_bytes(b"")
    (tmp_path / "w/junk.warc.gz").write_bytes(W._MAGIC + b"junk" * 1000)
    whole = gzip.compress(W.page_record(8, "u", "one") + W.page_record(9, "u", "two"))
    (tmp_path / "w/whole.warc.gz").write_bytes(whole + gzip.compress(W.page_record(7, "u", "cut"))[:-20])
    got = W.read_warc(spark, folder, 50).where("path like '%whole%'").collect()
    assert [(r.record, r.headers["x-page-id"]) for r in got] == [(0, "8"), (1, "9")]
    (tmp_path / "none").mkdir()
    assert W.read_warc(spark, f"file://{tmp_path}/none").count() == 0
    assert W.write_pages(pages.limit(0), f"file://{tmp_path}/e") == 0 and W.read_warc(spark, f"file://{tmp_path}/e").count() == 0


def test_very_long_urls(spark, tmp_path):
    rows = [(1, "http://a/" + "b c" * 100_000, "long"), (2, "http://a/", "short"), (3, "http://a/" + "x" * 65_536, "at the old bound")]
    folder = f"file://{tmp_path}/w"
    assert W.write_pages(spark.createDataFrame(rows, "page_id long, url string, html string").coalesce(1), folder) == 3
    for split in (1000, 1 << 20):
        assert sorted(map(tuple, W.pages_of(W.read_warc(spark, folder, split)).collect())) == rows
