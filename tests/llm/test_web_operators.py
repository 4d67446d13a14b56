"""WARC archives, dated URL lists, image copies and the pipeline."""

import base64
import hashlib
import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from contrastry.llm import images, url_lists, warc

PAGES = "page_id long, url string, html string, surt string, file string, role string"


def pages(spark, rows):
    return spark.createDataFrame([(*r, "x", "y", "z") for r in rows], PAGES)


def test_warc_round_trip(spark):
    rows = [(i, f"http://h{i % 3}.example.com/p{i}?q=ü {i}", f"<p>{i % 7}</p>" * (i % 5)) for i in range(60)]
    rows += [(60, None, None), (61, "not a url", ""), (62, "http://A.example.com/x#frag", "é" * 50_000), (62, "http://A.example.com/x#frag", "é" * 50_000), (None, "http://n.example.com/", "<p>only</p>")]
    table = pages(spark, rows)
    archive = warc.write_archive(table, roll_bytes=2000, lines_per_block=7)
    got = archive.read(archive.entries(table), with_payload=True).collect()
    assert len(got) == len(rows)
    first = {}
    for i, _, html in rows:
        if i is not None:
            first[html or ""] = min(i, first.get(html or "", i))
    html_of = {i: html or "" for i, _, html in rows}
    for x in got:
        raw = html_of[x.page_id].encode()
        assert x.payload_bytes == len(raw) and x.payload_digest == base64.b32encode(hashlib.sha1(raw).digest()).decode()
        keeper = first.get(html_of[x.page_id])
        if x.page_id is None or keeper == x.page_id:
            assert (x.record_type, x.refers_to) == ("response", None) and bytes(x.payload) == raw
        else:
            assert (x.record_type, x.refers_to) == ("revisit", keeper)
    assert sum(f[5] for f in archive.files) > 3
    for i, url, _ in rows[:20]:
        assert [int(r["x-page-id"]) for r in archive.lookup(url)] == [i]
    assert len(archive.lookup("http://a.example.com/x")) == 2 and archive.lookup("http://none.example.com/") == []
    empty = pages(spark, [])
    nothing = warc.write_archive(empty)
    assert nothing.read(nothing.entries(empty)).count() == 0 and nothing.lookup("http://a/") == []
    two = pages(spark, [(1, "http://a/", "x"), (2, "http://b/", "x")])
    few = warc.write_archive(two, min_revisit_bytes=10)
    assert {x.record_type for x in few.read(few.entries(two)).collect()} == {"response"}


def test_warc_roles_agree_however_digests_are_joined(spark, monkeypatch):
    rows = [(i, f"http://h/{i}", f"<p>{i % 4}</p>" if i % 3 else None) for i in range(40)] + [(None, "http://n/", "<p>1</p>")]
    ask = lambda: sorted(map(str, warc.roles(pages(spark, rows)).collect()))
    broadcast = ask()
    monkeypatch.setattr(warc, "BROADCAST_DIGESTS", 0)
    assert ask() == broadcast and len(broadcast) == len(rows)


def test_every_archived_url_is_found(spark):
    """Keys are sorted as they are stored, also where quoting changes their order."""
    tails = ["a1", "a@1", "ab", "a|b", "z", "é", "a{x}", "a*b", "a b", "ü/ü", "日本", "a%40c", "~x", "Zz", "a'b", "a[1]"]
    rows = [(i, f"http://h{i % 3}.example.com/{tail}{i // len(tails) or ''}", f"page {i}") for i, tail in enumerate(tails * 6)]
    rows = [(i, f"http://one.example.com/{tail}{i // len(tails)}", f"page {i}") for i, tail in enumerate(tails * 6)] + [(1000 + i, url, html + "x") for i, url, html in rows]
    for lines in (1, 3, 50):
        archive = warc.write_archive(pages(spark, rows), lines_per_block=lines)
        assert sum(f[6] for f in archive.files) == len(rows)
        for i, url, _ in rows:
            same = sorted(j for j, other, _ in rows if warc.reversed_host_key(other) == warc.reversed_host_key(url))
            assert sorted(int(r["x-page-id"]) for r in archive.lookup(url)) == same, url


def test_url_lists(spark):
    entries = spark.createDataFrame([("bad.com", 5, "add"), ("bad.com", 10, "remove"), ("bad.com", 100, "add"), ("x.org", 3, "add"), ("x.org", 3, "remove"), (None, 1, "add"), ("y.z", None, "add"), ("w.v", 1, "drop")], "rule string, day int, action string")
    rows = [(1, "http://a.b.bad.com/x", 5), (2, "http://bad.com", 9), (3, "https://bad.com:80/", 10), (4, "http://u@bad.com/", 4000), (5, "http://notbad.com/", 7), (6, None, 7), (7, "nonsense", 7), (8, "http://x.org/", 4), (2, "http://bad.com", 9), (9, "http://bad.com/", None)]
    captures = spark.createDataFrame([(*r, "x", "y") for r in rows], "page_id long, url string, fetch_day int, host string, rule string")
    got = {x.page_id: x for x in url_lists.evaluate(captures, entries).collect()}
    assert {i for i, x in got.items() if x.blocked} == {1, 2, 4} and got[2].captures == 2 and got[1].rule == "bad.com" and got[7].host == ""
    assert url_lists.evaluate(captures.limit(0), entries).count() == 0
    assert not any(x.blocked for x in url_lists.evaluate(captures, entries.limit(0)).collect())


def picture(seed):
    r = np.random.default_rng(seed)
    return images.wave_image(r.normal(size=64))


def test_image_copies(spark):
    def decode(raw):
        side = int(len(raw) ** 0.5)
        return np.frombuffer(bytes(raw), dtype=np.uint8).reshape(-1, side) if side and side * side == len(raw) else None

    def decode_copy(raw):
        return images.edited_copy(decode(raw))

    rows = [(i, picture(i % 40).tobytes(), "x") for i in range(60)] + [(90, None, "x"), (91, b"", "x"), (92, bytes(64), "x"), (None, picture(1).tobytes(), "x")]
    table = spark.createDataFrame(rows, "image_id long, image binary, votes string")
    everything = images.describe(table, decode)
    queries = images.describe(table.filter("image_id < 20"), decode_copy)
    found = images.search(queries, everything).collect()
    pairs = {(x.query_id, x.image_id) for x in found}
    want = {(q, i) for q in range(20) for i in range(60) if i % 40 == q % 40}
    assert len(pairs & want) >= 0.9 * len(want) and len(pairs - want) <= 3
    assert all(x.votes >= 8 for x in found)
    assert images.search(queries.limit(0), everything).count() == 0


def test_turned_and_resized_copies(spark):
    def turned(image, degrees, ratio):
        """The image turned and resized about its middle, grey outside."""
        h, w = image.shape
        c, s = np.cos(np.deg2rad(degrees)), np.sin(np.deg2rad(degrees))
        height, width = round((abs(h * c) + abs(w * s)) * ratio), round((abs(h * s) + abs(w * c)) * ratio)
        y, x = np.mgrid[0:height, 0:width]
        y, x = (y - (height - 1) / 2) / ratio, (x - (width - 1) / 2) / ratio
        y, x = c * y + s * x + (h - 1) / 2, c * x - s * y + (w - 1) / 2
        inside = (y >= 0) & (y <= h - 1) & (x >= 0) & (x <= w - 1)
        y, x = np.clip(y, 0, h - 1.001), np.clip(x, 0, w - 1.001)
        i, j = y.astype(int), x.astype(int)
        v = sum(image[i + a, j + b] * np.abs(1 - a - y + i) * np.abs(1 - b - x + j) for a in (0, 1) for b in (0, 1))
        return np.where(inside, v, 128).astype(np.uint8)

    rows = [(i, picture(i).tobytes()) for i in range(30)]
    table = spark.createDataFrame(rows, "image_id long, image binary")
    decode = lambda raw: np.frombuffer(bytes(raw), dtype=np.uint8).reshape(96, 96)
    everything = images.describe(table, decode).cache()
    for degrees, ratio in ((90, 1), (30, 1), (0, 0.8), (0, 1.25), (0, 2), (20, 1.1)):
        queries = images.describe(table, lambda raw, d=degrees, f=ratio: turned(decode(raw), d, f), images.QUERY_SCALES)
        found = images.search(queries, everything).collect()
        right = [x for x in found if x.query_id == x.image_id and abs(x.ratio - ratio) < 0.05 and abs(np.exp(1j * x.rotation) - np.exp(-1j * np.deg2rad(degrees))) < 0.05]
        assert len(right) >= 27 and len(found) - len(right) <= 1, (degrees, ratio, len(right), len(found))


def test_votes_do_not_depend_on_batches_or_on_the_number_of_corners(spark):
    """A large image has more corners than a slice had; small batches cut between images only."""
    r = np.random.default_rng(5)
    big = r.integers(0, 256, (500, 500), dtype=np.uint8)
    decode = lambda raw: np.frombuffer(bytes(raw), dtype=np.uint8).reshape(500, 500)
    table = spark.createDataFrame([(i, np.roll(big, i, axis=0).tobytes()) for i in range(3)], "image_id long, image binary").coalesce(1)
    n = sum(c[0] == 1 for c in images.corners(big))
    assert n > 2000
    everything = images.describe(table, decode)
    queries = images.describe(table.filter("image_id = 0"), decode)
    whole = {x.image_id: x.votes for x in images.search(queries, everything).collect()}
    assert set(whole) == {0, 1, 2} and whole[0] >= n
    before = spark.conf.get("spark.sql.execution.arrow.maxRecordsPerBatch")
    try:
        spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", "7")
        small = {x.image_id: x.votes for x in images.search(queries, everything.repartition(3)).collect()}
    finally:
        spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", before)
    assert small == whole


def test_hamming_tables_share_a_key_within_seven_bits():
    r = np.random.default_rng(3)
    bits = r.integers(0, 256, (200, 32), dtype=np.uint8)
    flipped = np.unpackbits(bits, axis=1)
    for row in flipped:
        row[r.choice(256, 7, replace=False)] ^= 1
    assert (images.table_keys(bits) == images.table_keys(np.packbits(flipped, axis=1))).any(axis=1).all()


@pytest.mark.parametrize("most", [0, 250_000])
def test_pairs_of_corners_equal_brute_force(spark, monkeypatch, most):
    monkeypatch.setattr(images, "BROADCAST_CORNERS", most)
    r = np.random.default_rng(4)
    base = r.integers(0, 256, (12, 32), dtype=np.uint8)

    def some(n, images_):
        out = []
        for i in range(images_):
            bits = np.unpackbits(base[r.integers(0, 12, n)], axis=1)
            bits ^= r.random(bits.shape) < 0.06
            out.append((i, *[[float(k) for k in range(n)]] * 4, np.packbits(bits, axis=1).tobytes()))
        return out

    queries, everything = some(7, 5), some(9, 20)
    frame = lambda rows: spark.createDataFrame([(a, b, c, d, e, bytearray(f)) for a, b, c, d, e, f in rows], images.CORNERS)
    got = [(x.image_id_q, x.corner_q, x.image_id_i, x.corner_i) for x in images.corner_pairs(frame(queries), frame(everything), 24).collect()]
    want = set()
    for q, *_, a in queries:
        for i, *_, b in everything:
            a_, b_ = (np.frombuffer(x, np.uint8).reshape(-1, 32) for x in (a, b))
            for j, x in enumerate(a_):
                for k, y in enumerate(b_):
                    near = np.unpackbits(x ^ y).sum() <= 24
                    if near and (images.table_keys(x[None]) == images.table_keys(y[None])).any():
                        want.add((q, j, i, k))
    assert len(got) == len(set(got)) and set(got) == want and len(want) > 30


def test_search_writes_matches_and_no_pairs_of_corners(spark, monkeypatch):
    """Both forms of the search agree; with broadcast tables no written table has more rows than images or matches."""
    vectors = [np.random.default_rng(k % 12).normal(size=64) + 0.05 * np.random.default_rng(100 + k).normal(size=64) for k in range(36)]
    table = spark.createDataFrame([(k, v.astype("float32").tolist()) for k, v in enumerate(vectors)], "image_id long, image array<float>")
    everything = images.describe(table, images.wave_image).cache()
    queries = images.describe(table.filter("image_id < 12"), images._wave_copy, images.QUERY_SCALES).cache()
    written, materialise = [], images.materialise

    def counted(df, label):
        out = materialise(df, label)
        written.append(out.count())
        return out

    monkeypatch.setattr(images, "materialise", counted)
    rounded = lambda rows: sorted((x.query_id, x.image_id, x.votes, *[round(v, 4) for v in x[3:]]) for x in rows)
    here = rounded(images.search(queries, everything).collect())
    assert len(here) >= 30 and max(written) <= max(36, len(here))
    monkeypatch.setattr(images, "BROADCAST_CORNERS", 0)
    assert rounded(images.search(queries, everything).collect()) == here


def test_copies_are_one_class_and_groups_follow_matches(spark):
    vectors = [np.random.default_rng(k).normal(size=64).astype("float32").tolist() for k in range(6)]
    rows = [(i, vectors[i % 6], "x") for i in range(1, 31)] + [(40, None, "x"), (41, [], "x"), (None, vectors[0], "x"), (7, vectors[1], "x")]
    table = spark.createDataFrame(rows, "image_id long, image array<float>, votes string")
    members, asked, found = images.copies_of(table, F.col("image_id") <= 12, images.wave_image, images._wave_copy)
    got = images.by_image(members, asked, found).collect()
    assert len(got) == len(rows)
    for x in got:
        if x.image_id is None or x.image_id >= 40:
            assert x.n_queries == 0 and x.votes is None
        else:
            of = {i % 6 for i in [x.image_id]}.pop()
            assert x.class_id == (of or 6) and x.group_id == x.class_id and x.best_query == x.class_id and x.votes >= 8
            assert x.n_queries == (3 if of == 1 else 2) and x.n_query_classes == 1
    assert images.by_image(*images.copies_of(table.limit(0), F.col("image_id") <= 12, images.wave_image, images._wave_copy)).count() == 0


def test_registered_image_query_finds_its_edited_copies(spark):
    sf = "/root/testdata/sf0.001"
    got = {x.image_id: x for x in images.op2_image_copies(spark, sf).collect()}
    ids = [r.vec_id for r in spark.read.parquet(f"{sf}/embeddings.parquet").select("vec_id").collect()]
    asked = [i for i in ids if i % 50 == 0]
    assert set(got) == set(ids) and sum(got[i].n_queries > 0 for i in asked) >= 0.9 * len(asked)


def test_pipeline(spark, tmp_path):
    import corpus_pipeline

    r = random.Random(8)
    words = {"en": "the and of water house north thing other".split(), "de": "der und über nicht schön zwischen straße wort".split()}
    rows = []
    for i in range(120):
        k = "en" if i % 2 else "de"
        rows.append((i, " ".join(r.choice(words[k]) for _ in range(60)) + f" u{i}@mail.example.com", k, ["a", "b", None][i % 3], 0))
    rows += [(200 + i, rows[i][1].replace("mail", "mail"), rows[i][2], "a", 0) for i in range(10)] + [(300, None, None, "a", None), (301, "12 34 !!", "en", "a", 8)]
    docs = spark.createDataFrame([(*x, 7) for x in rows], "doc_id long, text string, lang string, source string, n_chars long, copies long")
    at = docs
    kept = []
    for name, stage in corpus_pipeline.STAGES:
        at = stage(spark, at, str(tmp_path))
        at.write.parquet(f"{tmp_path}/{name}")
        at = spark.read.parquet(f"{tmp_path}/{name}")
        kept.append(at)
    assert {x.doc_id for x in kept[0].collect()} == {x[0] for x in rows} - {300, 301}
    assert {x.doc_id for x in kept[1].collect()} == set(range(120))
    assert all("<email>" in x.text and "@" not in x.text and x.n_chars == len(x.text) for x in kept[2].collect())
    size = sum(len(x.text.split()) for x in kept[2].collect())
    assert abs(sum(len(x.text.split()) for x in kept[3].collect()) - 1.5 * size) <= 0.05 * size
    assert kept[4].count() == kept[3].count()
    assert all(s.columns == corpus_pipeline.COLUMNS for s in kept[:4])
