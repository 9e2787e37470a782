"""Each stage of the corpus pipeline on rows with nulls, copies and repeated ids, and the whole of it."""

import collections
import random

import pytest

import corpus_pipeline

COLUMNS = ", ".join(["doc_id long", "text string", "lang string", "source string", "n_chars long"])
KEY = "-----BEGIN RSA PRIVATE KEY-----\nMIIEow\nAbCd\n-----END RSA PRIVATE KEY-----"
LONG = " ".join(f"word{i}" for i in range(60))


@pytest.fixture(scope="module")
def rows(spark):
    data = [
        (1, LONG), (1, LONG), (2, LONG + " more"), (None, LONG), (None, None), (3, ""), (4, None),
        (5, f"key one\n{KEY}\nsecret = abcdef123456"), (5, "other text of the same id entirely, with password = zyxwvu987"), (None, "token: qwerty0987654 alone here"),
    ]
    return spark.createDataFrame([(d, t, "en", f"s{k}", len(t or "")) for k, (d, t) in enumerate(data)], COLUMNS)


def test_near_duplicate_stage(spark, sf, rows):
    got = corpus_pipeline.drop_near_duplicates(spark, rows, sf)
    assert got.columns == corpus_pipeline.DOCUMENT_COLUMNS
    kept = [(r["doc_id"], r["text"]) for r in got.collect()]
    assert sum(t is not None and t.startswith(LONG) for _, t in kept) == 1 and (None, LONG) in kept
    assert {(None, None), (3, ""), (4, None)} <= set(kept) and sum(d == 5 for d, _ in kept) == 2


def test_secret_stage(spark, sf, rows):
    got = [r["text"] or "" for r in corpus_pipeline.mask_secrets(spark, rows, sf).collect()]
    assert len(got) == 10
    for gone in ("MIIEow", "END RSA", "abcdef123456", "zyxwvu987", "qwerty0987654"):
        assert not any(gone in t for t in got)
    assert sum(t.startswith(LONG) for t in got) == 4


def test_line_stage_by_force(spark, sf):
    lines = ["a first line that many documents share with others", "just another line of this corpus for a test", "short", "short"]
    data = [(k, "\n".join([lines[k % 2], " ".join(w + "abcdef"[k] * 3 for w in ("own", "words", "stand", "here", "apart")), lines[2 + k % 2]])) for k in range(6)]
    df = spark.createDataFrame([(d, t, "en", "s", len(t)) for d, t in data], COLUMNS)
    seen, want = set(), {}
    for d, t in data:
        kept = [x for x in t.split("\n") if x not in seen]
        seen |= set(t.split("\n"))
        want[d] = "\n".join(kept)
    assert {r["doc_id"]: r["text"] for r in corpus_pipeline.drop_lines(spark, df, sf).collect()} == want


def test_stages_without_rows_and_with_clashing_names(spark, sf, rows):
    none = rows.where("false")
    for name, stage in corpus_pipeline.STAGES:
        assert stage(spark, none, sf).count() == 0, name
    odd = rows.selectExpr("*", "1 as gone", "2 as row", "3 as live", "4 as n", "5 as h", "6 as component", "7 as _live", "8 as _gone")
    for name, stage in corpus_pipeline.STAGES:
        assert stage(spark, odd, sf).count() >= 0, name


def test_whole_pipeline(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    got = corpus_pipeline.run(spark, sf).collect()
    known = {r["doc_id"] for r in docs.select("doc_id").collect()}
    assert {r["doc_id"] for r in got} <= known
    fill = collections.Counter()
    for r in got:
        fill[r["sequence_id"]] += r["length"]
    assert max(fill.values()) <= 2048


def test_line_stage_on_many_copies_with_slips(spark, sf):
    """Of a line that very many documents have, each with slips of its own, the first stays alone."""
    draw = random.Random(23)
    letters = "abcdefghijklmnopqrstuvwxyz"
    base = " ".join("".join(draw.choices(letters, k=draw.randint(4, 8))) for _ in range(70))
    data = []
    for k in range(40):
        copy = list(base)
        for at in draw.sample([i for i, c in enumerate(base) if c != " "], len(base) // 22):
            copy[at] = draw.choice(letters)
        data.append((k, "".join(copy) + "\n" + " ".join("".join(draw.choices(letters, k=7)) for _ in range(9))))
    df = spark.createDataFrame([(d, t, "en", "s", len(t)) for d, t in data], COLUMNS)
    got = {r["doc_id"]: r["text"] for r in corpus_pipeline.drop_lines(spark, df, sf).collect()}
    assert got == {d: t if d == 0 else t.split("\n")[1] for d, t in data}
