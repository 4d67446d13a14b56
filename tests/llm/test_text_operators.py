"""Operators on documents against brute force, with nulls, empty and long texts, ties, repeats, empty tables and clashing columns."""

import hashlib
import random
import re
import sys
import zlib

import numpy as np
import pytest
from pyspark.sql import functions as F

from contrastry.llm import bpe, fingerprint, language, mixing, ngram_join, pii, quality
from contrastry.llm.common import released
from contrastry.llm.hashing import shingle_sets

DOCS = "doc_id long, text string, lang string, source string, n_chars long"
EXTRA = DOCS + ", node long, label string, n long, token long, mark long, base string, size long, score double"


def extra(rows):
    return [(*r, 1, "x", 2, 3, 4, "y", 5, 0.5) for r in rows]


ODD = [(1, None, None, None, None), (2, "", "en", "b", 0), (3, "   \n", "en", "a", 4), (4, "word", "en", "a", 4), (4, "word", "en", "a", 4), (5, "long " * 40_000, "en", None, 200_000), (None, "no id", None, "a", 5)]


@pytest.fixture(scope="module")
def odd(spark):
    return spark.createDataFrame(extra(ODD), EXTRA)


@pytest.fixture(scope="module")
def empty(spark):
    return spark.createDataFrame([], EXTRA)


# --- personal data -------------------------------------------------------------------------------

BASE = {"email": r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", "ip": r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", "card": r"[0-9]([\x20-]?[0-9])+", "phone": r"\+[0-9][\x20().0-9-]+[0-9]"}


def luhn(digits):
    total = 0
    for i, c in enumerate(reversed(digits)):
        v = int(c) * (1 + i % 2)
        total += v - 9 if v > 9 else v
    return total % 10 == 0


def brute_spans(text):
    out = []
    for kind, p in BASE.items():
        for m in re.finditer(p, text or ""):
            d = re.sub("[^0-9]", "", m[0])
            good = {"email": True, "ip": kind == "ip" and all(int(x) <= 255 for x in m[0].split(".")), "card": 13 <= len(d) <= 19 and luhn(d), "phone": 9 <= len(d) <= 15}[kind]
            if good:
                out.append(f"{kind}:{m.start()}:{m.end()}")
    return ",".join(out)


def test_pii_base_spans(spark, odd, empty):
    r = random.Random(5)
    bits = ["a", "b.c", "@", "x-1", ".", "1", "22", "300", "255", "0001", " ", "-", "+", "(", ")", "4356028377253607", "+1 (643) 555-2043", "é", "_", "%", "\n", "😀", "a@b.co", "1.2.3.4"]
    rows = [(i, "".join(r.choice(bits) for _ in range(r.randrange(0, 25))), None, None, None) for i in range(1500)]
    got = {x.doc_id: x.s for x in pii.detect(spark.createDataFrame(rows, DOCS)).select("doc_id", pii.written(F.col("base")).alias("s")).collect()}
    assert got == {i: brute_spans(t) for i, t, *_ in rows}
    assert pii.detect(odd).count() == len(ODD) and pii.detect(empty).count() == 0
    masked = pii.mask(spark.createDataFrame([(1, "mail a@b.co or +1 (643) 555-2043!", None, None, 0)], DOCS)).first().text
    assert masked == "mail <email> or <phone>!"


def test_pii_contexts_find_unseen_identifiers(spark):
    seeds = [(i, f"please write to user{i}@mail.example.com soon", None, None, None) for i in range(12)]
    unseen = [(100 + i, f"please write to user{i}(at)mail9 soon", None, None, None) for i in range(2)]
    clean = [(200 + i, f"the year was 19{i + 10} then", None, None, None) for i in range(12)]
    found = {x.doc_id: (x.b, x.a) for x in pii.detect(spark.createDataFrame(seeds + unseen + clean, DOCS)).select("doc_id", pii.written(F.col("base")).alias("b"), pii.written(F.col("added")).alias("a")).collect()}
    assert all(found[100 + i] == ("", f"email:16:{len('please write to ') + len(f'user{i}(at)mail9')}") for i in range(2))
    assert all(found[k][1] == "" for k in found if k < 100 or k >= 200)


# --- fingerprints --------------------------------------------------------------------------------


def test_fingerprints(spark, odd, empty):
    texts = ["Hello  World", "hello world", "ＨＥＬＬＯ world", "straße", "STRASSE", "", None, "x" * 70_000, "other"]
    rows = [(i, t, None, None, None) for i, t in enumerate(texts)]
    got = {x.doc_id: x for x in fingerprint.fingerprints(spark.createDataFrame(rows, DOCS).repartition(3)).collect()}
    assert len({got[i].fingerprint for i in (0, 1, 2)}) == 1 and got[3].fingerprint == got[4].fingerprint and got[5].fingerprint == got[6].fingerprint
    assert len({got[i].fingerprint for i in (0, 3, 5, 7, 8)}) == 5
    for i, t in enumerate(texts):
        t, nxt = t or "", texts[i - 1] or ""  # descending order; after the last the first
        k = len(t) // 3
        assert got[i].n_chars == len(t)
        assert got[i].edited_sha256 == hashlib.sha256((t[: len(t) - k] + nxt[:k]).encode()).hexdigest()
        assert got[i].near_next == float(got[i].fingerprint == got[(i - 1) % len(texts)].fingerprint)
        assert got[i].near_edited == float(got[i].fingerprint == got[i].edited_fingerprint)
    assert fingerprint.fingerprints(odd).count() == len(ODD) and fingerprint.fingerprints(empty).count() == 0
    classes = {x.doc_id: x.class_id for x in fingerprint.exact_classes(spark.createDataFrame(rows, DOCS)).collect()}
    assert classes == {0: 0, 1: 0, 2: 0, 3: 3, 4: 3, 5: 5, 6: 5, 7: 7, 8: 8}


def test_colliding_digests_are_split_by_bytes(spark, monkeypatch):
    docs = spark.createDataFrame([(i, t, None, None, None) for i, t in enumerate(["aa", "bb", "aa", "cc"])], DOCS)
    digests = spark.createDataFrame([(0, "d"), (1, "d"), (2, "d"), (3, "e")], "doc_id long, digest string")

    def fixed_digest(batches):
        import pandas as pd

        for b in batches:
            yield pd.DataFrame({"doc_id": b["doc_id"], "digest": "d", "canon": list(b["text"])})

    monkeypatch.setattr(fingerprint, "_canonicals", fixed_digest)
    split = fingerprint.split_buckets(docs, digests)
    assert sorted((x.doc_id, x.ordinal) for x in split.collect()) == [(0, 0), (1, 1), (2, 0)]


# --- byte-level BPE ------------------------------------------------------------------------------


def test_bpe_tree_equals_the_library():
    from contrastry import _tokenizer_assets

    small = bpe.TreeCoder(_tokenizer_assets.path(bpe.VOCABULARY), leaf_chars=7, window_chars=2)
    r = random.Random(9)
    bits = ["a", "B", "é", " ", "  ", "\n", "\t", "12", "'s", "'", "!", "日本", "\x1c", "\x85", "\xa0", "😀", "the", "ing", "́", "​", "\x00"]
    for _ in range(3000):
        t = "".join(r.choice(bits) for _ in range(r.randrange(0, 60)))
        ids = small.encode(t)
        assert ids == small.base.encode_ordinary(t)
        assert small.decode(ids, 3) == t.encode()
    plain = bpe.coder(_tokenizer_assets.path(bpe.VOCABULARY))
    long = "nospaceatall" * 5000
    assert plain.encode(long) == plain.base.encode_ordinary(long)


def test_bpe_rows(odd, empty):
    got = bpe.digest_documents(odd).collect()
    assert len(got) == len(ODD) and bpe.digest_documents(empty).count() == 0
    for x in got:
        if x.doc_id in (1, 2):
            assert x.n_tokens == 0 and x.ids_sha256 == x.decoded_sha256 == hashlib.sha256(b"").hexdigest()
        if x.doc_id == 5:
            assert x.decoded_sha256 == hashlib.sha256(b"long " * 40_000).hexdigest()
    assert [x.ids for x in bpe.encode_documents(odd).filter("doc_id = 4").collect()][0]


# --- language and quality ------------------------------------------------------------------------


def held_out(i):
    return zlib.crc32(str(i).encode()) % 4 == 2


def test_language(spark, odd, empty):
    words = {"en": "the and of water house north thing", "de": "der und straße über nicht schön zwischen", "fr": "le être où français château élève garçon"}
    r = random.Random(2)
    rows = [(i, " ".join(r.choice(words[k].split()) for _ in range(30)), k, "s", 1) for i in range(300) for k in [list(words)[i % 3]]]
    docs = spark.createDataFrame(rows, DOCS)
    got = {x.doc_id: x for x in language.predict(docs, language.learn(docs)).collect()}
    assert all(got[i].lang_pred == k and got[i].held_out == held_out(i) and 0 <= got[i].score <= 1 for i, _, k, *_ in rows)
    profiles = language.learn(docs)
    # The bundle of a text is the sum of its bound trigrams: the cosine follows.
    grams, _, _ = language.trigrams(["abc ü"])
    direct = language.gram_vectors(grams, profiles.dims, profiles.seed).sum(axis=0)
    assert np.allclose(profiles.cosines(["abc ü"])[0][0], profiles.prototypes @ (direct / np.linalg.norm(direct)), atol=1e-4)
    by_id = {x.doc_id: x for x in language.predict(odd, profiles).collect()}
    assert by_id[1].lang_pred == by_id[2].lang_pred == by_id[3].lang_pred == "und" and by_id[4].lang_pred != "und"
    assert language.predict(empty, profiles).count() == 0
    assert {x.lang_pred for x in language.predict(odd, language.learn(empty)).collect()} == {"und"}


def test_quality(spark, odd, empty):
    r = random.Random(3)
    words = "some plain words that one may read with ease".split()
    rows, labels = [], []
    for i in range(400):
        good = i % 3 != 0
        rows.append((i, " ".join(r.choice(words) + ("" if good else "!!") for _ in range(40)), None, None, 1))
        labels.append((i, int(good)))
    lab = spark.createDataFrame(labels, "doc_id long, quality int")
    got = {x.doc_id: x for x in quality.score_quality(spark.createDataFrame(rows, DOCS), lab).collect()}
    mine = [i for i in got if held_out(i)]
    assert np.mean([got[i].predicted == dict(labels)[i] for i in mine]) > 0.95
    assert all(0 <= x.score <= 1 and x.held_out == held_out(x.doc_id) and x.predicted == int(x.score >= 0.7) for x in got.values())
    nulls = spark.createDataFrame([(4, None), (None, 1)], "doc_id long, quality int")
    assert {x.score for x in quality.score_quality(odd, nulls).collect()} == {0.5}
    assert quality.score_quality(empty, lab).count() == 0


# --- n-gram join ---------------------------------------------------------------------------------


def brute_components(texts, width=4, percent=85):
    sets = []
    for t in texts:
        w = re.findall(r"[^\x20\x09-\x0D]+", "".join(c.lower() if "A" <= c <= "Z" else c for c in t or ""))
        sets.append({tuple(w[i : i + width]) for i in range(len(w) - width + 1)} if len(w) >= width else {tuple(w)} if w else set())
    group = list(range(len(texts)))
    for i in range(len(texts)):
        for j in range(i):
            both = len(sets[i] & sets[j])
            if both and 100 * both >= percent * len(sets[i] | sets[j]) and group[i] != group[j]:
                a, b = sorted((group[i], group[j]))
                group = [a if g == b else g for g in group]
    return [len(s) for s in sets], group


def test_ngram_join_matches_brute_force(spark, odd, empty, monkeypatch):
    r = random.Random(4)
    vocabulary = [f"w{i}" for i in range(400)]
    base = [[r.choice(vocabulary) for _ in range(r.choice([60, 90, 140]))] for _ in range(8)]
    common = [r.choice(vocabulary) for _ in range(60)]
    texts = []
    for i in range(260):
        w = list(base[0] if i < 150 else base[i % 8])
        for _ in range(r.randrange(0, 5)):
            w[r.randrange(len(w))] = r.choice(vocabulary)
        if i % 9 == 0:
            w = common + [r.choice(vocabulary) for _ in range(r.randrange(2, 40))]
        texts.append(" ".join(w).upper() if i % 2 else "\t ".join(w))
    texts += [None, "", "one", "ONE", "one two three", "one  two\nthree", "a b c d"]
    rows = [(i, t, None, None, None) for i, t in enumerate(texts)]
    docs = spark.createDataFrame(rows, DOCS).repartition(3)
    sizes, group = brute_components(texts)
    for small in (48, 6):  # large buckets, hubs and blocks, too
        monkeypatch.setattr(ngram_join, "SMALL_BUCKET", small)
        monkeypatch.setattr(ngram_join, "BLOCK_NODES", 32)
        got = {x.doc_id: (x.n_shingles, x.component_id) for x in ngram_join.NgramJoin(docs).classes().collect()}
        assert got == {i: (sizes[i], group[i]) for i in range(len(texts))}
    got = ngram_join.NgramJoin(odd).classes().collect()
    assert len(got) == len(ODD) and {x.component_id for x in got if x.doc_id == 4} == {4}
    assert ngram_join.NgramJoin(empty).classes().count() == 0


@pytest.mark.skipif(not sys.platform.startswith("linux"), reason="reads /proc")
def test_a_worker_gives_free_memory_back():
    """What a task has freed below blocks still in use stays with the worker, unless it is given back."""
    resident = lambda: int(open("/proc/self/statm").read().split()[1]) * 4096 / 1e6  # noqa: E731, SIM115
    kept = []

    def run(batches):
        for batch in batches:
            held = [bytearray(2000) for _ in range(50_000)]
            kept.extend(held[::500])
            yield batch

    before = resident()
    assert list(run(iter([1]))) == [1]
    assert resident() - before > 60
    assert list(released(run)(iter([2, 3]))) == [2, 3]
    assert resident() - before < 30


def test_ngram_join_loses_no_link(spark, monkeypatch):
    """A hot group of near copies has more links than connect it; each is found once."""
    r = random.Random(6)
    base = [f"w{i}" for i in range(120)]
    texts = []
    for i in range(150):
        w = list(base if i < 110 else [f"v{i % 4}x{k}" for k in range(60)])
        for _ in range(r.randrange(0, 4)):
            w[r.randrange(len(w))] = f"new{r.randrange(10**6)}"
        texts.append(" ".join(w))
    texts += [texts[0], texts[0].upper(), None, ""]
    sets = [{tuple(w[k : k + 4]) for k in range(len(w) - 3)} for w in ((t or "").lower().split() for t in texts)]
    alike = lambda x, y: bool(x and y) and x != y and 100 * len(x & y) >= 85 * len(x | y)
    want = {(i, j) for i in range(len(texts)) for j in range(i) if alike(sets[i], sets[j])}
    distinct = {frozenset(s) for s in sets}
    degree = [sum(alike(s, t) for t in distinct) for s in sets]
    docs = spark.createDataFrame([(i, t, None, None, None) for i, t in enumerate(texts)], DOCS).repartition(3)
    for small, block in ((48, 128), (6, 16)):
        monkeypatch.setattr(ngram_join, "SMALL_BUCKET", small)
        monkeypatch.setattr(ngram_join, "BLOCK_NODES", block)
        join = ngram_join.NgramJoin(docs)
        pairs = [(x.a, x.b) for x in join.links().collect()]
        docs_of = {}
        for x in join.memberships().collect():
            docs_of.setdefault(x.node, []).append(x.doc_id)
        assert len(pairs) == len(set(pairs)) == sum(sum(alike(s, t) for t in distinct) for s in distinct) // 2
        assert {(max(i, j), min(i, j)) for a, b in pairs for i in docs_of[a] for j in docs_of[b]} == want
        got = {x.doc_id: x for x in join.classes().collect()}
        assert [got[i].n_links for i in range(len(texts))] == degree
        assert got[0].component_links == len([1 for a, b in pairs if got[docs_of[a][0]].component_id == 0])


def test_shingle_hashes_stand_for_shingles():
    sets = list(shingle_sets([b"a b c d e", b"A b  c d e", b"", b"a b", b"b a"], 4))
    assert len(sets[0]) == 2 and (sets[0] == sets[1]).all() and len(sets[2]) == 0 and len(sets[3]) == 1 and sets[3][0] != sets[4][0]


# --- mixing --------------------------------------------------------------------------------------


def test_share_out():
    assert mixing.share_out([("a", 100), ("b", 100), (None, 100)]) == {"a": 200.0, "b": pytest.approx(250 / 3), None: pytest.approx(500 / 3)}
    assert mixing.share_out([]) == {}
    assert mixing.share_out([("a", 0)]) == {"a": 0.0}


def test_flight_keeps_totals():
    r = np.random.default_rng(1)
    p, size = np.full(500, 0.37), r.integers(0, 900, 500).astype(float)
    out = mixing.flight(p, size, r.random(500))
    assert ((out > 0) & (out < 1)).sum() <= 2
    assert out.sum() == pytest.approx(p.sum()) and (out * size).sum() == pytest.approx((p * size).sum())
    landed = mixing.land(out, size)
    assert set(landed) <= {0.0, 1.0}


def test_mix(spark, odd, empty):
    r = random.Random(6)
    rows = [(i, " ".join(["w"] * r.randrange(1, 200)), None, ["big", "s1", "s2", None][0 if i % 3 else r.randrange(4)], None) for i in range(3000)]
    docs = spark.createDataFrame(rows, DOCS)
    got = mixing.mix(docs, block_rows=64).collect()
    assert len(got) == 3000 and all(x.taken in (0, x.size, 2 * x.size) for x in got)
    for s in {x.source for x in got}:
        mine = [x for x in got if x.source == s]
        assert mine[0].source_size == sum(x.size for x in mine)
        assert abs(sum(x.taken for x in mine) - mine[0].target) <= 200
    again = mixing.mix(docs.repartition(7), block_rows=64).collect()
    assert sorted((x.doc_id, x.taken) for x in got) == sorted((x.doc_id, x.taken) for x in again)
    assert sorted(str(x.size) for x in mixing.mix(odd).collect()) == sorted(str(len((t or "").split())) for _, t, *_ in ODD)
    assert mixing.mix(empty).count() == 0
