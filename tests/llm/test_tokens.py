"""BPE, packing and token ledger against the tokenizers library."""

import hashlib
import zlib

import numpy as np
import pyarrow as pa
from treegrow import _tokenizer_assets
from tokenizers import Tokenizer

from treegrow.llm import bpe, packing, token_ledger
from treegrow.llm import textkernel as K

PATH = _tokenizer_assets.path("word_bpe_49k.json")
LIB = Tokenizer.from_file(PATH)


def ids_of(text):
    return LIB.encode(text or "", add_special_tokens=False).ids


def test_kernel_words_and_long_spans():
    t = pa.array(["The quick the", None, "", " a\tb\né ", "y" * (3 << 20) + " z"])
    h, first = K.word_hashes(t)
    assert first.tolist() == [0, 3, 3, 3, 6, 8] and h[0] == h[2] and h[0] != h[1]
    alone, _ = K.word_hashes(pa.array(["z", "é"]))
    assert alone[0] == h[7] and alone[1] == h[5]


def test_encode_matches_the_library(spark, sf, docs):
    c = bpe.BpeCodec(PATH)
    texts = [r["text"] for r in docs.select("text").collect()] + [r["text"] for r in spark.read.parquet(f"{sf}/documents.parquet").select("text").collect()]
    for t, (ids, n, text) in zip(texts, c.encode(pa.array(texts, pa.string()))):
        want = ids_of(t)
        assert np.frombuffer(ids, "<u4").tolist() == want and n == len(want)
        assert text.decode() == LIB.decode(want, skip_special_tokens=False)
    assert 0 < c.exact_merges < c.proposals


def test_caches_turn_over(monkeypatch):
    monkeypatch.setattr(bpe, "_UNITS_WITH_TEXTS", 10)
    c = bpe.BpeCodec(PATH)
    texts = [f"word{i} other{i % 7}, again" for i in range(200)]
    for _ in range(2):
        for lo in range(0, 200, 20):
            part = texts[lo : lo + 20]
            assert [np.frombuffer(r[0], "<u4").tolist() for r in c.encode(pa.array(part))] == [ids_of(t) for t in part]


def test_digests(docs, none):
    got = {(r["doc_id"], r["n_tokens"]): r for r in bpe.digest_documents(docs, PATH).collect()}
    assert len(got) == 8 and bpe.digest_documents(none, PATH).count() == 0
    r = got[(2, 0)]
    assert r["ids_sha256"] == r["decoded_sha256"] == hashlib.sha256(b"").hexdigest()


def check_packed(rows, texts, capacity):
    pieces = {}
    for r in rows:
        pieces.setdefault(r["doc_id"], []).append(r)
    bins = {}
    for r in rows:
        bins.setdefault(r["sequence_id"], []).append((r["offset"], r["length"]))
    for own in bins.values():
        at = 0
        for offset, length in sorted(own):
            assert offset == at
            at += length
        assert at <= capacity
    for doc, text in texts.items():
        ids = np.array([*ids_of(text), 0], "<u4")
        for r in pieces[doc]:
            assert zlib.crc32(ids[r["start"] : r["start"] + r["length"]].tobytes()) == r["ids_crc32"]
        assert sum(r["length"] for r in pieces[doc]) == len(ids)
    return len(bins)


def test_packing(spark, sf, docs, none):
    real = spark.read.parquet(f"{sf}/documents.parquet")
    rows = packing.pack_documents(real, PATH).collect()
    n = check_packed(rows, {r["doc_id"]: r["text"] for r in real.collect()}, 2048)
    assert n <= sum(r["length"] for r in rows) / 2048 + 2
    assert packing.pack_documents(none, PATH).count() == 0
    small = packing.pack_documents(docs.where("doc_id <> 6"), PATH, 16).collect()
    check_packed(small, {r["doc_id"]: r["text"] for r in docs.where("doc_id <> 6").collect()}, 16)


def test_fullest_is_optimal():
    rng = np.random.default_rng(1)
    for _ in range(100):
        sizes = rng.integers(1, 30, rng.integers(1, 8)).tolist()
        room = int(rng.integers(1, 60))
        counts = {s: sizes.count(s) for s in sizes}
        best = max(sum(s for i, s in enumerate(sizes) if m >> i & 1) for m in range(1 << len(sizes)) if sum(s for i, s in enumerate(sizes) if m >> i & 1) <= room)
        got = packing.fullest(counts, room)
        assert sum(got) == best and all(got.count(s) <= counts[s] for s in got)


def test_ledger(spark, docs, none, tmp_path):
    counts = token_ledger.token_counts(docs, {"words": None, "bpe": PATH})
    led = token_ledger.Ledger(spark, str(tmp_path / "ledger"))
    assert led.totals().count() == 0
    assert led.commit("1", token_ledger.inserts(counts)) and not led.commit("1", token_ledger.inserts(counts))
    assert led.commit("2", token_ledger.deletes(counts.where("doc_id = 1"))) and led.commit("3", token_ledger.inserts(token_ledger.token_counts(none, {"words": None})))
    led.commit("4", token_ledger.revisions(counts.where("doc_id = 7").withColumn("new", counts.n_tokens + 5), "new"))
    got = {(r["source"], r["lang"], r["tokenizer"]): (r["documents"], r["tokens"]) for r in led.totals().collect()}
    assert ("a", "en", "words") not in got and got[("a", "de", "words")] == (1, 6)
    assert got[(None, None, "bpe")] == (1, 0) and got[("b", "en", "words")] == (2, 21)
    assert got[("c", "fr", "bpe")] == (1, len(ids_of(docs.where("doc_id = 5").first()["text"])))


def test_ledger_query(spark, sf):
    from treegrow.llm import queries

    rows = spark.read.parquet(f"{sf}/documents.parquet").orderBy("doc_id").collect()
    want, seen = {}, set()
    for r in rows:
        if r["text"] in seen:
            continue
        seen.add(r["text"])
        for name, n in (("words-1", len(r["text"].split())), ("word-bpe-49k-1", len(ids_of(r["text"])))):
            d, t = want.get((r["source"], r["lang"], name), (0, 0))
            want[(r["source"], r["lang"], name)] = (d + 1, t + n + 1)
    got = {(r["source"], r["lang"], r["tokenizer"]): (r["documents"], r["tokens"]) for r in queries.op6_token_ledger(spark, sf).collect()}
    assert got == want
