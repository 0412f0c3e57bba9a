from __future__ import annotations

import hashlib
import random
import zlib
from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

from llm import jpeg, packing, url_filter, warc
from llm.common import fresh_dir, table
from tests.llm.helpers import SF, awkward, awkward_rows, empty

PAGES = "page_id long, url string, html string"


def page_rows():
    big = "<html>" + "é" * 200
    return [(5, "http://a.org/x", big), (3, "http://a.org/y", big), (9, None, big), (4, "http://a.org/\r\nX: 1", None), (6, "u", ""), (7, "u", "short"), (8, "u", "short"), (None, "n", big), (10, "u", "x\r\n\r\ny" * 40), (5, "http://a.org/x", big)]


def brute_pages(rows):
    first = {}
    for i, _, h in rows:
        data = (h or "").encode()
        if len(data) >= 100 and i is not None:
            first[data] = min(first.get(data, i), i)
    out = []
    for i, _, h in rows:
        data = (h or "").encode()
        revisit = data in first and i is not None and i != first[data]
        out.append((i, len(data), hashlib.sha256(data).hexdigest(), "revisit" if revisit else "response", first[data] if revisit else None))
    return sorted(out, key=str)


def test_archives_read_back(spark):
    pages = spark.createDataFrame(page_rows(), PAGES).withColumns({c: F.lit("clash") for c in ("digest", "first", "of", "n", "archive")})
    got = sorted(map(tuple, warc.archive_and_read(pages.repartition(3)).collect()), key=str)
    assert got == brute_pages(page_rows())
    assert warc.archive_and_read(spark.createDataFrame([], PAGES)).count() == 0


def test_selected_records_only(spark):
    folder = fresh_dir(spark, "warc")
    index = warc.write_archives(spark.createDataFrame(page_rows(), PAGES).repartition(2), folder)
    got = warc.read_records(index.filter("url = 'http://a.org/x'"), folder).collect()
    assert {(r["page_id"], r["url"]) for r in got} == {(5, "http://a.org/x")}
    assert index.count() == len(page_rows())


def test_whole_archive_is_plain_gzip_of_records(spark):
    folder = fresh_dir(spark, "warc")
    index = warc.write_archives(spark.createDataFrame(page_rows(), PAGES).coalesce(1), folder).toPandas()
    store, root = warc.filesystem(folder)
    import gzip

    with store.open_input_file(f"{root}/{index['archive'][0]}") as f:
        whole = gzip.decompress(f.read())
    assert whole.count(b"WARC/1.1\r\n") == len(page_rows())


def test_ranges_merge_only_near_ones():
    import pandas as pd

    frame = pd.DataFrame({"offset": [0, 10, 500, 505], "length": [10, 5, 5, 5]})
    got = [(o, n, len(rows)) for o, n, rows in warc.merge_ranges(frame, gap=20, most=1000)]
    assert got == [(0, 15, 2), (500, 10, 2)]
    assert [n for _, n, _ in warc.merge_ranges(frame, gap=1000, most=100)] == [15, 10]


def brute_url(url):
    rest = url.partition("://")[2] if url and "://" in url else ""
    for c in "?#":
        rest = rest.partition(c)[0]
    host, slash, path = rest.partition("/")
    host = "".join(c.lower() if "A" <= c <= "Z" else c for c in host)
    path = slash + path
    hits = [(len(h + p), len(h), h + p, v) for h, p, v in url_filter.QUERY_RULES if (host == h or host.endswith("." + h)) and path.startswith(p)]
    best = max(hits, default=None)
    return host, path, best[2] if best else None, best[3] if best else "allow"


URLS = [
    None, "", "no scheme", "http://", "http:///x", "http://ORG/", "http://org", "https://example.org/es/a?b", "http://www.example.org/en/1x", "http://www.example.org/en/2", "http://xexample.org/es/", "http://a.com/fr/", "http://com/de/1#x",
    "http://a.com/en/", "http://example.org:80/es/", "http://u@example.org/es/x", "http://example.org./es/", "http://a.org?x://b.com/de/", "http://é.org/É", "http://example.org#/es/", "http://a.b.c.d.example.org/es/é", "http://..org/", "ftp://EXAMPLE.ORG/es", "x://y://org/",
    "http://" + "a." * 60 + "org/" + "p" * 5000, "http://a.org/\n/x", "http://a\n.org/x",
]


@pytest.mark.parametrize("rows_per_sweep", [3, 20_000])
def test_urls_equal_brute_force(spark, rows_per_sweep):
    rows = [(i, u) for i, u in enumerate(URLS * 3)] + [(None, "http://a.org/"), (0, None)]
    pages = spark.createDataFrame(rows, "page_id long, url string").withColumns({c: F.lit("clash") for c in ("zone", "key", "host", "path", "rule", "uid")})
    got = url_filter.judge_urls(pages, url_filter.query_rules(spark), rows_per_sweep=rows_per_sweep).collect()
    assert Counter(map(tuple, got)) == Counter((i, *brute_url(u)) for i, u in rows)
    assert url_filter.judge_urls(spark.createDataFrame([], "page_id long, url string"), url_filter.query_rules(spark)).count() == 0


def test_many_nested_rules_equal_brute_force(spark):
    r = random.Random(4)
    hosts = ["org", "b.org", "a.b.org", "com", "b.com"]
    rules = list({(r.choice(hosts), "/" + "".join(r.choice("xy/") for _ in range(r.randint(0, 4)))): r.choice(["allow", "block"]) for _ in range(60)}.items())
    urls = ["http://" + r.choice(["", "w."]) + r.choice(hosts) + "/" + "".join(r.choice("xy/") for _ in range(r.randint(0, 6))) for _ in range(300)]
    got = {x["page_id"]: (x["rule"], x["verdict"]) for x in url_filter.judge_urls(spark.createDataFrame(list(enumerate(urls)), "page_id long, url string"), spark.createDataFrame([(h, p, v) for (h, p), v in rules], "host string, path string, verdict string")).collect()}
    for i, u in enumerate(urls):
        host, path, *_ = brute_url(u)
        hits = [(len(h + p), len(h), h + p, v) for (h, p), v in rules if (host == h or host.endswith("." + h)) and path.startswith(p)]
        assert got[i] == (max(hits)[2:] if hits else (None, "allow"))


def test_url_plan_is_native(spark):
    plan = url_filter.judge_urls(table(spark, SF, "pages"), url_filter.query_rules(spark))._jdf.queryExecution().executedPlan().toString()
    assert "Python" not in plan and "Arrow" not in plan and "CartesianProduct" not in plan


@pytest.fixture(scope="module")
def library():
    from tokenizers import Tokenizer

    return Tokenizer.from_file(packing.default_tokenizer())


def test_ids_equal_the_tokenizer_library(spark, library):
    texts = [r["text"] for r in table(spark, SF, "documents").select("text").collect()] + [r[1] or "" for r in awkward_rows()] + ["a<|endoftext|> b", "<|endoftext|>", "x <|endoftext|><|endoftext|>y<|endoftext", "a  b \n c", "\x00\x01"]
    want = library.encode_batch(texts, add_special_tokens=False)
    for text, ids in zip(texts, want, strict=True):
        assert packing.encode_ids(text, packing.default_tokenizer()) == np.array(ids.ids, dtype="<u4").tobytes()


def check_packing(spark, docs, library, capacity=2048):
    got = packing.pack_documents(docs).toPandas()
    rows = docs.select("doc_id", "text").collect()
    want = Counter()
    for doc_id, text in rows:
        ids = np.array([*library.encode(text or "", add_special_tokens=False).ids, packing.END], dtype="<u4")
        for k, (start, length) in enumerate(packing.cuts(len(ids), capacity)):
            want[doc_id, k, start, length, zlib.crc32(ids[start : start + length].tobytes())] += 1
    keys = got[["doc_id", "piece", "start", "length", "ids_crc32"]].astype(object).where(lambda x: x.notna(), None)
    assert Counter((None if i is None else int(i), *map(int, rest)) for i, *rest in keys.itertuples(index=False)) == want
    ordered = got.sort_values(["sequence_id", "offset"])
    assert (ordered["offset"] == ordered.groupby("sequence_id")["length"].cumsum() - ordered["length"]).all()
    assert got.groupby("sequence_id")["length"].sum().max() <= capacity
    return got


def test_packing_is_whole_and_tight(spark, library):
    got = check_packing(spark, table(spark, "/root/testdata/sf0.01", "documents"), library)
    assert got["sequence_id"].nunique() <= 1.02 * got["length"].sum() / packing.CAPACITY + 1


def test_packing_awkward_rows(spark, library):
    check_packing(spark, awkward(spark), library)
    assert packing.pack_documents(empty(spark)).count() == 0


def test_pieces_cover_each_document():
    for n in (1, 2047, 2048, 2049, 4096, 5000):
        pieces = packing.cuts(n, 2048)
        assert sum(p[1] for p in pieces) == n and all(p[1] == 2048 for p in pieces[1:]) and 1 <= pieces[0][1] <= 2048


def test_small_groups_are_packed_again(spark):
    r = random.Random(6)
    pieces = spark.createDataFrame([(i, 0, 0, r.randint(1, 2047), 0, i) for i in range(6000)], "doc_id long, piece int, start long, length long, ids_crc32 long, uid long")
    from llm.common import Scratch

    with Scratch(spark, "test") as scratch:
        got = packing.plan_sequences(pieces, scratch, group=500).toPandas()
    assert len(got) == 6000
    assert got.groupby("sequence_id")["length"].sum().max() <= 2048
    assert got["sequence_id"].nunique() <= 1.03 * got["length"].sum() / 2048 + 1


def test_lengths_that_fill_no_bins_end_in_bounded_groups(spark, monkeypatch):
    """No two pieces share a sequence: one round, no group ever grows."""
    pieces = spark.range(60_000).selectExpr("id AS doc_id", "0 AS piece", "0L AS start", "1100 + id % 300 AS length", "0L AS ids_crc32", "id AS uid")
    from llm.common import Scratch

    with Scratch(spark, "test") as scratch:
        got = packing.plan_sequences(pieces, scratch)
        assert got.select("sequence_id").distinct().count() == 60_000
        written = spark.read.parquet(f"{scratch.root}/packed0")
        assert written.groupBy("grp").count().agg(F.max("count")).first()[0] < 1.3 * packing.GROUP
        store = spark._jvm.org.apache.hadoop.fs.Path(scratch.root).getFileSystem(spark._jsc.hadoopConfiguration())
        assert not store.exists(spark._jvm.org.apache.hadoop.fs.Path(f"{scratch.root}/packed1"))


def test_media_awkward_rows(spark):
    got = jpeg.text_media(awkward(spark)).collect()
    assert len(got) == len(awkward_rows())
    texts = {r[0]: (r[1] or "").encode() for r in awkward_rows()}
    for row in got:
        data = texts[row["doc_id"]]
        padded = data + b"\xff" * (-len(data) % 576 if data else 576)
        assert (row["n_bytes"], row["payload_bytes"]) == (len(data), len(padded))
        assert row["payload_sha256"] == hashlib.sha256(padded).hexdigest()
        assert row["tail_crc32"] == zlib.crc32(padded[-32:])
    same = {(r["media_sha256"], r["feature"]) for r in got if r["doc_id"] in (0, 2)}
    assert len(same) == 1
    assert jpeg.text_media(empty(spark)).count() == 0


def test_media_round_trip_of_all_sizes():
    r = random.Random(3)
    payloads = [jpeg.padded(bytes(r.randrange(256) for _ in range(n))) for n in (0, 1, 575, 576, 577, 5000, 300_000)] + [b"\xff" * 576, b"\x00\xff" * 576]
    for payload, (pictures, thumbs) in zip(payloads, jpeg.read_pictures(jpeg.write_pictures(payloads)), strict=True):
        assert b"".join(t.tobytes() for t in thumbs) == payload
        assert all(p.width == 192 for p in pictures)


class Bits:
    def __init__(self):
        self.text = ""

    def put(self, value: int, size: int) -> None:
        self.text += format(value, f"0{size}b") if size else ""

    def bytes(self) -> bytes:
        text = self.text + "1" * (-len(self.text) % 8)
        return bytes(int(text[i : i + 8], 2) for i in range(0, len(text), 8)).replace(b"\xff", b"\xff\x00")


def colour_picture(mcus: list[list[int]], across: int, down: int, restart: int) -> bytes:
    """A 4:2:0 picture by hand: four luminance blocks and two others a unit,
    with an AC coefficient and a run of sixteen zeros in some blocks."""
    dc = {s: (c, n) for s, c, n in jpeg._codes(jpeg.DC_LENGTHS, jpeg.DC_SYMBOLS)}
    ac_lengths, ac_symbols = bytes([0, 2, 1] + [0] * 13), bytes([0x00, 0x11, 0xF0])
    ac = {s: (c, n) for s, c, n in jpeg._codes(ac_lengths, ac_symbols)}
    parts, bits, last = [], Bits(), [0, 0, 0]
    for i, unit in enumerate(mcus):
        if restart and i and i % restart == 0:
            parts.append(bits.bytes())
            bits, last = Bits(), [0, 0, 0]
        for b, value in enumerate([*unit, 3, -2]):
            k = 0 if b < 4 else b - 3
            d = value - last[k]
            last[k] = value
            size = abs(d).bit_length()
            bits.put(*dc[size])
            bits.put(d if d >= 0 else d + (1 << size) - 1, size)
            if b % 2:
                bits.put(*ac[0xF0])
                bits.put(*ac[0x11])
                bits.put(1, 1)
            bits.put(*ac[0])
    parts.append(bits.bytes())
    scan = parts[0]
    for i, p in enumerate(parts[1:]):
        scan += bytes([0xFF, 0xD0 + i % 8]) + p
    frame = bytes([8]) + (16 * down).to_bytes(2, "big") + (16 * across - 3).to_bytes(2, "big") + bytes([3, 1, 0x22, 0, 2, 0x11, 0, 3, 0x11, 0])
    seg = jpeg._segment
    return b"\xff\xd8" + seg(0xE0, b"JFIF\0") + seg(0xFE, b"note") + seg(0xDB, bytes([0, 16]) + bytes([1]) * 63) + seg(0xC0, frame) + seg(0xC4, b"\0" + jpeg.DC_LENGTHS + jpeg.DC_SYMBOLS) + seg(0xC4, b"\x10" + ac_lengths + ac_symbols) + (seg(0xDD, restart.to_bytes(2, "big")) if restart else b"") + seg(0xDA, bytes([3, 1, 0, 2, 0, 3, 0, 0, 63, 0])) + scan + b"\xff\xd9"


@pytest.mark.parametrize("restart", [0, 2])
def test_colour_picture_with_subsampling(restart):
    r = random.Random(restart)
    mcus = [[r.randint(-60, 60) for _ in range(4)] for _ in range(6)]
    [(pictures, thumbs)] = jpeg.read_pictures([colour_picture(mcus, 3, 2, restart)])
    want = np.zeros((4, 6), dtype=int)
    for i, unit in enumerate(mcus):
        y, x = divmod(i, 3)
        for b, value in enumerate(unit):
            want[2 * y + b // 2, 2 * x + b % 2] = np.clip(round(value * 16 / 8 + 128), 0, 255)
    assert (pictures[0].width, pictures[0].height) == (45, 32)
    assert (thumbs[0] == want).all()


def test_progressive_pictures_are_refused():
    data = colour_picture([[0, 0, 0, 0]], 1, 1, 0).replace(b"\xff\xc0", b"\xff\xc2")
    with pytest.raises(ValueError, match="baseline"):
        jpeg.read_pictures([data])
