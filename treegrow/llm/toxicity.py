"""Toxicity by a weighted finite-state pattern grammar.

Words are mapped to symbols: insult stems (learned: prefixes or whole words that occur almost only in
toxic documents), threat verbs, targets, negations, reporting verbs, clause ends.  Transducers for negation,
reported speech and targets are composed into one machine that reads the symbols of a clause, and a last one
reads its output backwards for targets that follow; what they write is, for each insult or threat, the
pattern it stands in: is a person addressed, is it negated, is it reported speech.  Each pattern has a weight learned from the labels, so
what counts is the matched clause, not the word alone; a document's score is the noisy-or of its clauses.
A threat's weight is learned for its verb and pattern, from documents without an insult (so that a verb that
is a plain word of another language, as "die", weighs little); each counts once a document, by what it adds
to the rate of matchless texts.

Labels are learned from a sample of at most FIT_ROWS labelled rows outside the held-out fifth.  Evidence
for a stem is counted by distinct documents up to near copies (documents of equal least word-pair hash
count once), so a copied text does not make stems of all its words.

Defined results: null, empty or matchless texts get the rate of toxic rows among matchless training
texts, below 0.5; without usable labels all scores are 0; repeated label rows count as the largest;
repeated documents are scored each by itself; texts of any length are read whole.
"""

from __future__ import annotations

import math
import re
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from treegrow.llm import textkernel as K
from treegrow.llm.transducers import Transducer, composed

FIT_ROWS = 20_000
PREFIXES = (4, 5, 6)
LEAST_DOCUMENTS = 3
FOLDS = 5
THREAT_PRIOR = 0.6

# Closed-class words of the four languages of the corpus.
TARGETS = "you your yours yourself he she they them his her their u du dich dir dein ihr euch sie er tu toi te vous votre il elle ils tú tu te usted ustedes él ella ellos".split()
NEGATIONS = "not no never isn't aren't don't nicht kein keine nie pas ne jamais nunca ni".split()
REPORTS = "said says say wrote writes called calls told claims quote quoted sagt sagte schrieb dit dijo escribió dice".split()
THREATS = "kill hurt destroy burn beat die töten schlagen sterben tuer frapper mourir matar golpear morir".split()

_CLAUSE_END = re.compile(rb"[.!?;:\n]")
_THREAT = re.compile(rb"(?i)(?<![^\x20\x09-\x0D.,;:!?\"'()\[\]])(?:" + b"|".join(w.encode() for w in THREATS) + rb")(?![^\x20\x09-\x0D.,;:!?\"'()\[\]])")
_WORD = re.compile(rb"[^\x20\x09-\x0D]+")
_EDGE = b".,;:!?\"'()[]"


def _symbols() -> dict[bytes, str]:
    out = {}
    for symbol, words in (("G", TARGETS), ("N", NEGATIONS), ("R", REPORTS), ("T", THREATS)):
        for w in words:
            out[w.encode()] = symbol
    return out


SYMBOLS = _symbols()


def _machines() -> tuple[Transducer, Transducer]:
    """Forwards: negation, then reported speech, then targets seen before; backwards: targets that follow.

    An insult (I) or threat (T) is written with the marks n, r and g that hold where it stands.  A threat
    without a target on either side is written as any other word.
    """
    marked = [c + "n" * n + "r" * r for c in "IT" for n in (0, 1) for r in (0, 1)]
    # Negation holds for the three words after it: the state is the number of words that are left.
    negation = {(k, x): (max(0, k - 1), x + "n" if k and x in "IT" else x) for k in range(4) for x in "-GNRIT"}
    negation |= {(k, "N"): (3, "N") for k in range(4)}
    reported = {(0, "R"): (1, "R")} | {(1, x): (1, x + "r") for x in marked if not x.endswith("r")}
    before = {(0, "G"): (1, "G")} | {(1, x): (1, x + "g") for x in marked}
    after = dict(before) | {(0, x): (0, "-") for x in marked if x[0] == "T"} | {(1, x + "g"): (1, x + "g") for x in marked}
    symbols = "-GNRIT"
    forwards = composed(composed(Transducer(negation), Transducer(reported), symbols), Transducer(before), symbols)
    return forwards, Transducer(after, backwards=True)


_FORWARDS, _BACKWARDS = _machines()


def compose(clause: str) -> list[tuple[int, str]]:
    """Run the composed transducers over the symbols of one clause: (position, pattern) of each insult or threat.

    Negation holds for the three words after it; reported speech until the clause ends; a target counts
    anywhere in the clause.  A threat without a target is no match.
    """
    written = _BACKWARDS.run(_FORWARDS.run(clause))
    return [(i, x[0] + "".join(m for m in "gnr" if m in x[1:])) for i, x in enumerate(written) if x[0] in "IT"]


@dataclass
class Grammar:
    """Learned weights: stem hash -> share toxic, pattern -> log-odds shift, threat verb and pattern -> toxic
    and all documents with it, share toxic without any match; without labels nothing is fitted."""

    stems: np.ndarray = field(default_factory=lambda: np.zeros(0, np.uint64))
    weight: np.ndarray = field(default_factory=lambda: np.zeros(0))
    shift: dict[str, float] = field(default_factory=dict)
    base: float = 0.0
    threats: dict[str, tuple[int, int]] = field(default_factory=dict)
    fitted: bool = False

    def matches(self, texts: pa.Array):
        """Per text with a match: its index and the (pattern, stem weight) of each matched clause part.

        A threat's pattern is followed by its verb; it has no stem weight.
        """
        for at, part in K.slices(texts):
            buf, off = K.raw(part)
            starts, ends, first = K.spans(buf, off)
            if not len(starts) or not self.fitted:
                continue
            weight = np.zeros(len(starts))
            for hashes, which in features(buf, starts, ends) if len(self.stems) else ():
                pos = np.minimum(np.searchsorted(self.stems, hashes), len(self.stems) - 1)
                hit = self.stems[pos] == hashes
                np.maximum.at(weight, which[hit], self.weight[pos[hit]])
            hits = np.flatnonzero(weight)
            verbs = np.array([m.start() for m in _THREAT.finditer(buf.tobytes())], np.int64)
            owner = np.searchsorted(first, hits, "right") - 1
            threatener = np.searchsorted(off, verbs, "right") - 1
            for n in np.union1d(owner, threatener).tolist():
                text = buf[off[n] : off[n + 1]].tobytes()
                own = {int(starts[h] - off[n]): weight[h] for h in hits[owner == n]}
                found = []
                for lo, hi in self._clauses(text, [*own, *(verbs[threatener == n] - off[n]).tolist()]):
                    words = [(m.start() + lo, m.group().strip(_EDGE).lower()) for m in _WORD.finditer(text[lo:hi])]
                    marks = "".join("I" if p in own else SYMBOLS.get(w, "-") for p, w in words)
                    for i, pattern in compose(marks):
                        at_word, word = words[i]
                        found.append((pattern, own[at_word]) if at_word in own else (f"{pattern}:{word.decode()}", 0.0))
                if found:
                    yield at + n, found

    @staticmethod
    def _clauses(text: bytes, places: list[int]):
        """The clauses that hold a match, as byte ranges cut at word boundaries."""
        ends = [m.end() for m in _CLAUSE_END.finditer(text) if m.end() == len(text) or text[m.end()] in b" \t\n\v\f\r" or m.group() == b"\n"]
        bounds = np.array([0, *ends, len(text)])
        for k in np.unique(np.searchsorted(bounds, np.array(places, np.int64), "right")).tolist():
            yield int(bounds[k - 1]), int(bounds[k]) if k < len(bounds) else len(text)

    def threat(self, pattern: str) -> float:
        """Share toxic of a threat; few documents are drawn to its verb's plain threat, this to THREAT_PRIOR."""
        kind, verb = pattern.split(":")
        a, n = self.threats.get(f"Tg:{verb}", (0, 0))
        share = (a + 2 * THREAT_PRIOR) / (n + 2)
        if kind != "Tg":
            z = math.log(share / (1 - share)) + self.shift.get("I" + kind[1:], 0.0)
            a, n = self.threats.get(pattern, (0, 0))
            share = (a + 2 / (1 + math.exp(-z))) / (n + 2)
        return share

    def score(self, found: list[tuple[str, float]]) -> float:
        clean = 1 - self.base
        for pattern, p in found:
            if pattern[0] == "I":
                z = math.log(p / (1 - p)) + self.shift.get(pattern, 0.0)
                clean *= 1 - 1 / (1 + math.exp(-max(-8.0, min(8.0, z))))
        for pattern in {pattern for pattern, _ in found if pattern[0] == "T"}:
            clean *= min(1.0, (1 - self.threat(pattern)) / (1 - self.base))
        return 1 - clean

    def scores(self, texts: pa.Array) -> np.ndarray:
        out = np.full(len(texts), self.base)
        for n, found in self.matches(texts):
            out[n] = self.score(found)
        return out


def features(buf: np.ndarray, starts: np.ndarray, ends: np.ndarray):
    """(hashes, word numbers) of the whole words, without edge punctuation, and of their prefixes."""
    edge = np.zeros(256, bool)
    edge[list(_EDGE)] = True
    ends = ends.copy()
    for _ in range(2):
        ends -= (ends - starts > 1) & edge[buf[ends - 1]]
    size = ends - starts
    whole = np.flatnonzero(size >= 3)
    yield K.span_hashes(buf, starts[whole], ends[whole]), whole
    for k in PREFIXES:
        long = np.flatnonzero(size > k)
        yield K.span_hashes(buf, starts[long], starts[long] + k), long


def _document_features(texts: pa.Array):
    """Per text: its distinct feature hashes and its near-copy signature."""
    for _, part in K.slices(texts):
        buf, off = K.raw(part)
        starts, ends, first = K.spans(buf, off)
        cols = [(h, np.searchsorted(first, w, "right") - 1) for h, w in features(buf, starts, ends)]
        h, owner = (np.concatenate(c) for c in zip(*cols))
        grams, of = K.ngram_hashes(part)
        least = np.full(len(part), np.iinfo(np.uint64).max, np.uint64)
        np.minimum.at(least, of, grams)
        order = np.argsort(owner, kind="stable")
        h, cuts = h[order], np.searchsorted(owner[order], np.arange(len(part) + 1))
        for n in range(len(part)):
            yield np.unique(h[cuts[n] : cuts[n + 1]]), least[n]


def _signed(x: np.ndarray) -> pa.Array:
    return pa.array(x.astype(np.uint64).view(np.int64), pa.int64())


def training_sample(docs: DataFrame, labels: DataFrame, rows: int = FIT_ROWS) -> DataFrame:
    """text, toxic of at most about ``rows`` labelled documents outside the held-out fold."""
    own = labels.where(F.col("toxic").isNotNull() & F.col("doc_id").isNotNull()).groupBy("doc_id").agg(F.max("toxic").cast("int").alias("toxic"))
    own = own.where(F.crc32(F.col("doc_id").cast("string").cast("binary")) % FOLDS != 0)
    total = own.count()
    share = min(1.0, rows / max(total, 1))
    own = own.where(F.pmod(F.xxhash64("doc_id", F.lit(5)), F.lit(1_000_000)) < int(share * 1_000_000))
    return docs.select("doc_id", "text").join(F.broadcast(own), "doc_id").select("text", "toxic")  # about ``rows`` rows at most


def fit(docs: DataFrame, labels: DataFrame, rows: int = FIT_ROWS) -> Grammar:
    spark = docs.sparkSession
    sample = training_sample(docs, labels, rows)

    def toxic_features(batches):
        for b in batches:
            for f, sign in _document_features(b.column(0)):
                yield pa.RecordBatch.from_arrays([_signed(f), _signed(np.full(len(f), sign))], ["feature", "signature"])

    counted = sample.where("toxic = 1").select("text").mapInArrow(toxic_features, "feature long, signature long").groupBy("feature").agg(F.count_distinct("signature").alias("a"))
    # Every feature of enough toxic documents is weighed; their number is bounded by that of the sampled rows.
    rank = counted.where(F.col("a") >= LEAST_DOCUMENTS).toArrow()
    found = rank["feature"].to_numpy().view(np.uint64)
    stems = np.sort(found)
    toxic = dict(zip(found.tolist(), rank["a"].to_pylist()))
    sent = spark.sparkContext.broadcast(stems)

    def clean_features(batches):
        stems = sent.value
        for b in batches:
            for f, sign in _document_features(b.column(0)):
                f = f[stems[np.minimum(np.searchsorted(stems, f), len(stems) - 1)] == f] if len(stems) else f[:0]
                yield pa.RecordBatch.from_arrays([_signed(f), _signed(np.full(len(f), sign))], ["feature", "signature"])

    counted = sample.where("toxic = 0").select("text").mapInArrow(clean_features, "feature long, signature long").groupBy("feature").agg(F.count_distinct("signature").alias("b"))
    clean = {int(np.int64(r["feature"]).view(np.uint64)): r["b"] for r in counted.collect()}  # no more rows than stems
    share = {s: (toxic[s] - 0.4) / (toxic[s] + 2 * clean.get(s, 0)) for s in toxic}
    chosen = sorted(s for s, p in share.items() if p >= 0.9)
    g = Grammar(np.array(chosen, np.uint64), np.array([min(0.995, share[s]) for s in chosen]), fitted=True)

    def patterns(batches):
        for b in batches:
            seen = np.zeros(b.num_rows, bool)
            toxic = b.column(1).to_numpy(zero_copy_only=False)
            rows = []
            for n, found in g.matches(b.column(0)):
                seen[n] = True
                patterns = {p for p, _ in found}
                insults = {p for p in patterns if p[0] == "I"}
                rows += [(p, int(toxic[n])) for p in insults or patterns]
            rows += [("", int(t)) for t in toxic[~seen]]
            yield pa.RecordBatch.from_arrays([pa.array([r[0] for r in rows], pa.string()), pa.array([r[1] for r in rows], pa.int32())], ["pattern", "toxic"])

    seen = sample.mapInArrow(patterns, "pattern string, toxic int").groupBy("pattern").agg(F.sum("toxic").alias("a"), F.sum(1 - F.col("toxic")).alias("b")).collect()
    if not seen:
        return Grammar()
    g.threats = {r["pattern"]: (r["a"], r["a"] + r["b"]) for r in seen if r["pattern"].startswith("T")}  # four contexts a verb
    odds = {r["pattern"]: math.log((r["a"] + 1) / (r["b"] + 1)) for r in seen if r["pattern"].startswith("I")}
    a, b = (sum(r[c] for r in seen if r["pattern"].startswith("I")) for c in "ab")
    g.shift = {p: max(-4.0, min(1.0, z - math.log((a + 1) / (b + 1)))) for p, z in odds.items()}
    none = next((r for r in seen if not r["pattern"]), None)
    g.base = min(0.4, none["a"] / max(1, none["a"] + none["b"])) if none else 0.0
    return g


def score(docs: DataFrame, grammar: Grammar) -> DataFrame:
    """doc_id, held_out, score, predicted of every document: one narrow Arrow map."""

    def run(batches):
        for b in batches:
            s = grammar.scores(b.column(2))
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array(s), pa.array((s >= 0.5).astype(np.int32))], ["doc_id", "held_out", "score", "predicted"])

    fold = F.crc32(F.col("doc_id").cast("string").cast("binary")) % FOLDS == 0
    return docs.select("doc_id", F.coalesce(fold, F.lit(False)).alias("held_out"), "text").mapInArrow(run, "doc_id long, held_out boolean, score double, predicted int")


def keep_clean(docs: DataFrame, grammar: Grammar) -> DataFrame:
    """The documents, all columns, that the grammar does not call toxic."""
    names, types = docs.columns, ", ".join(f"`{c}` {t}" for c, t in docs.dtypes)
    text = names.index("text")

    def run(batches):
        for b in batches:
            yield b.filter(pa.array(grammar.scores(b.column(text)) < 0.5))

    return docs.mapInArrow(run, types)
