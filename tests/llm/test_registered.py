"""The registered queries over whole small tables against brute force, and pipeline stages on odd rows."""

import base64
import hashlib
import re
import zlib

import duckdb
from contrastry import _tokenizer_assets
import pytest
import tiktoken

import corpus_pipeline
from contrastry.llm import mixing, registry

SF, LABELLED = "/root/testdata/sf0.001", "/root/testdata/sf0.01"
WORDS = re.compile(r"[^\x20\x09-\x0D]+")


def table(name, sf=SF):
    return duckdb.sql(f"SELECT * FROM '{sf}/{name}.parquet'").df()


@pytest.fixture(scope="module")
def docs():
    d = table("documents")
    return {int(i): t or "" for i, t in zip(d.doc_id, d.text)}


def rows(spark, name, sf=SF):
    return registry.QUERIES[name](spark, sf).collect()


def test_op1(spark, docs):
    from test_text_operators import brute_spans

    got = {r.doc_id: r for r in rows(spark, "op1_pii")}
    assert set(got) == set(docs)
    for i, text in docs.items():
        base = brute_spans(text)
        assert got[i].base_sha256 == hashlib.sha256(base.encode()).hexdigest()
        assert set(filter(None, base.split(","))) <= set(filter(None, got[i].spans.split(",")))
        assert [got[i].n_email, got[i].n_ip, got[i].n_card, got[i].n_phone] == [base.count(f"{k}:") for k in ("email", "ip", "card", "phone")]


def test_op3(spark, docs):
    got = {r.doc_id: r for r in rows(spark, "op3_exact_digest")}
    order = sorted(docs, reverse=True)
    for i, nxt in zip(order, order[1:] + order[:1]):
        text = docs[i]
        k = len(text) // 3
        edited = text[: len(text) - k] + docs[nxt][:k]
        assert got[i].n_chars == len(text) and got[i].edited_sha256 == hashlib.sha256(edited.encode()).hexdigest()
    prints = {}
    for i, text in docs.items():
        assert prints.setdefault(text, got[i].fingerprint) == got[i].fingerprint


def auc(pairs):
    good, bad = [s for s, y in pairs if y], [s for s, y in pairs if not y]
    return sum((g > b) + (g == b) / 2 for g in good for b in bad) / (len(good) * len(bad))


def test_op4_held_out(spark):
    labels = table("labels", LABELLED).set_index("doc_id").quality.to_dict()
    got = rows(spark, "op4_quality", LABELLED)
    assert all(r.held_out == (zlib.crc32(str(r.doc_id).encode()) % 4 == 2) and 0 <= r.score <= 1 and r.predicted == int(r.score >= 0.7) for r in got)
    held = [(r.score, labels[r.doc_id]) for r in got if r.held_out and r.doc_id in labels]
    assert len(held) > 50 and auc(held) >= 0.95


def test_op5(spark, docs):
    with open(_tokenizer_assets.path("byte_bpe_multi_50k.tiktoken"), "rb") as f:
        ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
    plain = tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})
    got = {r.doc_id: r for r in rows(spark, "op5_byte_bpe")}
    for i, text in docs.items():
        ids = plain.encode_ordinary(text)
        raw = b"".join(x.to_bytes(4, "little") for x in ids)
        assert (got[i].n_tokens, got[i].ids_sha256, got[i].decoded_sha256) == (len(ids), hashlib.sha256(raw).hexdigest(), hashlib.sha256(text.encode()).hexdigest())


def test_op6_held_out(spark):
    d = table("documents", LABELLED).set_index("doc_id")
    got = rows(spark, "op6_language_id", LABELLED)
    assert all(r.held_out == (zlib.crc32(str(r.doc_id).encode()) % 4 == 2) for r in got)
    held = [r for r in got if r.held_out and isinstance(d.lang[r.doc_id], str) and r.lang_pred != "und"]
    assert len(held) > 150 and sum(r.lang_pred == d.lang[r.doc_id] for r in held) >= 0.95 * len(held)


def test_op7(spark, docs):
    lower = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
    sets = {}
    for i, text in docs.items():
        w = WORDS.findall(text.translate(lower))
        sets[i] = {tuple(w[k : k + 4]) for k in range(len(w) - 3)} if len(w) >= 4 else ({tuple(w)} if w else set())
    parent = {i: i for i in docs}

    def root(i):
        while parent[i] != i:
            i = parent[i]
        return i

    ids = sorted(i for i in docs if sets[i])
    for a in ids:
        for b in ids:
            if a < b and 100 * len(sets[a] & sets[b]) >= 85 * len(sets[a] | sets[b]):
                x, y = sorted((root(a), root(b)))
                parent[y] = x
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in rows(spark, "op7_ngram_join")}
    assert got == {i: (len(sets[i]), root(i)) for i in docs}


def test_op9(spark):
    d = table("documents")
    got = {r.doc_id: r for r in rows(spark, "op9_source_mix")}
    size = {int(i): len(WORDS.findall(t or "")) for i, t in zip(d.doc_id, d.text)}
    source = {int(i): s if isinstance(s, str) else None for i, s in zip(d.doc_id, d.source)}
    total = {s: sum(size[i] for i in size if source[i] == s) for s in set(source.values())}
    order = sorted(total, key=lambda s: (s is None, s or ""))
    weight = {s: (3, 1, 2)[k % 3] for k, s in enumerate(order)}
    capped, target = set(), {}
    while True:  # share what is left by weight until none is above twice its size
        left = 1.5 * sum(total.values()) - sum(2 * total[s] for s in capped)
        free = [s for s in order if s not in capped]
        target = {s: 2.0 * total[s] for s in capped} | {s: left * weight[s] / sum(weight[x] for x in free) for s in free}
        over = {s for s in free if target[s] > 2 * total[s]}
        if not over:
            break
        capped |= over
    for i, r in got.items():
        assert r.size == size[i] and r.source_size == total[source[i]] and r.target == pytest.approx(target[source[i]])
        assert r.taken <= 2 * r.size and (r.size == 0 or r.taken % r.size == 0)
    for s in order:
        taken = sum(r.taken for i, r in got.items() if source[i] == s)
        assert abs(taken - target[s]) <= max((size[i] for i in size if source[i] == s), default=0)
    assert {i: r.taken for i, r in got.items()} == {r.doc_id: r.taken for r in rows(spark, "op9_source_mix")}


def test_op10(spark):
    d = table("pages")
    first = {}
    for i, html in sorted(zip(d.page_id, d.html)):
        first.setdefault(html or "", int(i))
    got = rows(spark, "op10_warc")
    assert len(got) == len(d)
    html_of = dict(zip(d.page_id, d.html))
    for r in got:
        raw = (html_of[r.page_id] or "").encode()
        keeper = first[html_of[r.page_id] or ""]
        assert r.payload_bytes == len(raw) and r.payload_digest == base64.b32encode(hashlib.sha1(raw).digest()).decode()
        assert (r.record_type, r.refers_to) == (("response", None) if keeper == r.page_id else ("revisit", keeper))


ODD = [
    (1, None, None, None, None), (2, "", "en", "b", 0), (3, "   \n", "en", "a", 4), (4, "word", "en", "a", 4), (4, "word", "en", "a", 4), (4, "other text here", "en", "a", 4),
    (5, "long words " * 40_000, "en", None, 440_000), (None, "no id but text", None, "a", 5), (None, "no id but text", None, "a", 5), (None, "another one without", "en", "a", 5),
]


def test_pipeline_on_odd_rows(spark):
    schema = "doc_id long, text string, lang string, source string, n_chars long, mark string, place_row int, place_file string, copies int"
    odd = spark.createDataFrame([(*r, "x", 1, "y", 2) for r in ODD], schema)
    at, kept = odd, {}
    for name, stage in corpus_pipeline.STAGES:
        at = corpus_pipeline.materialise(stage(spark, at, ""), "odd")
        kept[name] = at.collect()
    texts = lambda name: sorted(str((r.doc_id, r.text[:20])) for r in kept[name])
    assert texts("language identification") == sorted(str((r[0], r[1][:20])) for r in ODD if r[1] and re.search("[a-z]", r[1]))
    documents = sorted(str(x) for x in {(4, "word"), (4, "other text here"), (5, ("long words " * 2)[:20]), (None, "no id but text"), (None, "another one without")})
    assert texts("n-gram Jaccard join") == texts("personal data") == documents
    assert any(r.doc_id is None for r in kept["source mixing"]) and set(texts("source mixing")) <= set(documents)
    assert len(kept["byte-level BPE"]) == len(kept["source mixing"])
    at = odd.limit(0)
    for _, stage in corpus_pipeline.STAGES:
        at = corpus_pipeline.materialise(stage(spark, at, ""), "none")
        assert at.count() == 0


def test_near_copies_without_ids_and_with_one_id_for_two_texts(spark):
    base = " ".join(f"w{i}" for i in range(200))
    near = base.replace("w199", "x")
    rows_ = [(None, base, "en", "a", 0), (7, near, "en", "a", 0), (7, "another text of seven words in all", "en", "a", 0), (9, base, "en", "a", 0)]
    docs = spark.createDataFrame(rows_, "doc_id long, text string, lang string, source string, n_chars long")
    got = sorted((r.doc_id, r.text) for r in corpus_pipeline.drop_near_copies(spark, docs, "").collect())
    assert got == [(7, "another text of seven words in all"), (7, near)]


def test_mixed_rows_are_those_that_the_mix_takes(spark):
    rows_ = [(None if i % 3 == 0 else i % 10, "w " * (i % 7), "s" if i % 2 else None) for i in range(400)]
    docs = spark.createDataFrame(rows_, "doc_id long, text string, source string")
    taken = mixing.mix(docs)
    out = mixing.mixed(docs).collect()
    assert taken.count() == len(rows_) and len(out) == taken.agg({"copies": "sum"}).first()[0]
    assert any(r.doc_id is None for r in out)
