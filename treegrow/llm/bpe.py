"""BPE encoding and decoding by speculation and verification.

Texts are cut into pretokens as arrays over the bytes of a whole batch; the vocabulary never joins across
them, so each distinct pretoken is encoded once and its ids are reused (words with bytes outside ASCII and
the Latin letters of two bytes, apostrophes or ``<`` are cut by the library's own rules and kept whole).
For the distinct new pretokens of a batch

1. an automaton over the vocabulary proposes a leftmost-longest tiling of all of them in one scan;
2. every adjacent pair of proposed tokens is looked up, as arrays, in a table of compatible pairs (a
   pair is compatible if merging the joined symbols of the two gives back exactly the two; a single
   token if merging its symbols gives back itself).  A sequence all of whose adjacent pairs are
   compatible is the result of the merge procedure;
3. pretokens with an incompatible pair, or not fully tiled, go through the exact merge procedure.

Defined results: null and empty texts give no ids; special-token strings in a text give their ids, as
the tokenizers library does by default; a pretoken of any length is merged in n log n.
"""

from __future__ import annotations

import hashlib
import itertools
import json
import re
from collections.abc import Iterator
from functools import lru_cache

import ahocorasick
import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from treegrow.llm import textkernel as K

END = "</w>"
_MARK = "\x01"
_UNITS = 600_000  # entries of the table of known units; texts take more room, so fewer are kept with them
_UNITS_WITH_TEXTS = 400_000
_MAX_PAIRS = 1_000_000
_ODD = np.uint64(0x6A09E667F3BCC909)  # tells whole words from pretokens of the same bytes

# Kinds of bytes: white space, letter, digit, other; odd words are those with a byte of kind ODD_KIND.
SPACE_KIND, LETTER_KIND, DIGIT_KIND, OTHER_KIND, ODD_KIND = range(5)
LATIN_LEAD, TIMES, DIVIDED = 0xC3, 0x97, 0xB7  # the two-byte letters from U+00C0 on, and the two signs among them
_KIND = np.full(256, ODD_KIND, np.uint8)
_KIND[0x21:0x7F] = OTHER_KIND
_KIND[[*b"abcdefghijklmnopqrstuvwxyzABCDEFGHIJKLMNOPQRSTUVWXYZ"]] = LETTER_KIND
_KIND[[*b"0123456789"]] = DIGIT_KIND
_KIND[[*b" \t\n\v\f\r"]] = SPACE_KIND
_KIND[[*b"'<"]] = ODD_KIND


def byte_alphabet() -> list[str]:
    """The printable stand-in of each byte: printable Latin-1 bytes stand for themselves, the rest follow from 256 on."""
    keep = [*range(33, 127), *range(161, 173), *range(174, 256)]
    spare = iter(range(256, 512))
    return [chr(b) if b in keep else chr(next(spare)) for b in range(256)]


class Units:
    """What is known of units (pretokens, or whole odd words) by 64-bit key, in arrays.

    A full table drops the half that was used longest ago.
    """

    def __init__(self, size: int, texts: bool):
        self.size, self.clock, self.n, self.filled = size, 0, 0, 0
        self.keys, self.place = np.zeros(0, np.uint64), np.zeros(0, np.int32)  # sorted keys and their entries
        self.start, self.count, self.used = np.zeros(1024, np.int64), np.zeros(1024, np.int32), np.zeros(1024, np.int32)
        self.ids = np.zeros(4096, np.uint32)
        self.text = np.empty(1024, object) if texts else None

    def find(self, keys: np.ndarray) -> np.ndarray:
        """The entry of each key, -1 where it is not known; what is found counts as used now."""
        self.clock += 1
        if not len(self.keys):
            return np.full(len(keys), -1, np.int32)
        at = np.minimum(np.searchsorted(self.keys, keys), len(self.keys) - 1)
        found = np.where(self.keys[at] == keys, self.place[at], np.int32(-1))
        self.used[found[found >= 0]] = self.clock
        return found

    def _room(self, entries: int, ids: int) -> None:
        if self.n + entries > len(self.start):
            more = max(len(self.start), entries)
            self.start, self.count, self.used = (np.concatenate([x, np.zeros(more, x.dtype)]) for x in (self.start, self.count, self.used))
            if self.text is not None:
                self.text = np.concatenate([self.text, np.empty(more, object)])
        if self.filled + ids > len(self.ids):
            self.ids = np.concatenate([self.ids, np.zeros(max(len(self.ids), ids), np.uint32)])

    def add(self, keys: np.ndarray, found: list[tuple[int, ...]], texts: list[bytes] | None) -> np.ndarray:
        """New entries, in the order given; their numbers."""
        count = np.fromiter(map(len, found), np.int32, len(found))
        total = int(count.sum())
        self._room(len(found), total)
        own = slice(self.n, self.n + len(found))
        self.ids[self.filled : self.filled + total] = np.fromiter(itertools.chain.from_iterable(found), np.uint32, total)
        self.start[own] = self.filled + np.cumsum(count) - count
        self.count[own], self.used[own] = count, self.clock
        if texts is not None:
            self.text[own] = texts
        place = np.arange(self.n, self.n + len(found), dtype=np.int32)
        self.n, self.filled = self.n + len(found), self.filled + total
        order = np.argsort(keys)
        both, where = np.concatenate([self.keys, keys[order]]), np.concatenate([self.place, place[order]])
        order = np.argsort(both, kind="stable")
        self.keys, self.place = both[order], where[order]
        return place

    def trim(self) -> None:
        """Keep the half used last, once there are too many entries."""
        if self.n <= self.size:
            return
        keep = np.zeros(self.n, bool)
        keep[np.argsort(-self.used[: self.n], kind="stable")[: self.size // 2]] = True
        number = np.cumsum(keep, dtype=np.int32) - 1
        stays = keep[self.place]
        self.keys, self.place = self.keys[stays], number[self.place[stays]]
        count = self.count[: self.n][keep]
        self.ids = gathered(self.ids, self.start[: self.n][keep], count)
        self.start, self.count, self.used = np.cumsum(count, dtype=np.int64) - count, count, self.used[: self.n][keep]
        if self.text is not None:
            self.text = self.text[: self.n][keep]
        self.n, self.filled = len(count), len(self.ids)


def gathered(flat: np.ndarray, start: np.ndarray, count: np.ndarray) -> np.ndarray:
    """The runs ``flat[start : start + count]``, one after the other."""
    stop = np.cumsum(count, dtype=np.int64)
    return flat[np.repeat(start - stop + count, count) + np.arange(int(stop[-1]) if len(stop) else 0)]


class BpeCodec:
    """One tokenizer file, with caches that are bounded and local to a worker process."""

    def __init__(self, path: str, texts: bool = True, speculate: bool = True):
        from tokenizers import Tokenizer
        from tokenizers.models import BPE

        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        model = spec["model"]
        self.texts, self.speculate = texts, speculate
        self.suffix = model["end_of_word_suffix"] or ""
        self.vocab: dict[str, int] = model["vocab"]
        merges = [tuple(m.split(" ")) if isinstance(m, str) else tuple(m) for m in model["merges"]]
        self._ending = BPE(vocab=self.vocab, merges=merges, end_of_word_suffix=self.suffix or None)
        self._inner = BPE(vocab=self.vocab, merges=merges)
        self.special = {t["content"]: t["id"] for t in spec["added_tokens"]}
        self._library = Tokenizer.from_file(path)
        self._special_re = re.compile("(" + "|".join(map(re.escape, sorted(self.special, key=len, reverse=True))) + ")") if self.special else None
        n = max([*self.vocab.values(), *self.special.values()]) + 1
        self.name = np.empty(n, object)
        for s, i in [*self.vocab.items(), *self.special.items()]:
            self.name[i] = s
        self.name_bytes = [(s or "").encode() for s in self.name]
        self.length = np.zeros(n, np.int64)
        self._auto = ahocorasick.Automaton() if speculate else None
        for s, i in self.vocab.items() if speculate else ():
            own = s[: -len(END)] + _MARK if self.suffix and s.endswith(END) and len(s) > len(END) else s
            self.length[i] = len(own)
            self._auto.add_word(own, i)
        if speculate:
            self._auto.make_automaton()
        alphabet = byte_alphabet()
        self._latin = {c: "".join(alphabet[b] for b in chr(c).encode()) for c in [*range(0x21, 0x7F), *range(0xC0, 0x100)]}
        self._plain = re.compile("[\x21-\x7eÀ-ÿ]+")
        low = "a-zß-öø-ÿ"
        self._cut = re.compile(rf"'s|'t|'re|'ve|'m|'ll|'d|[{low}]+|[0-9]|[^\s0-9{low}]+")
        self.units = Units(_UNITS_WITH_TEXTS if texts else _UNITS, texts)
        self._known = np.zeros(0, np.int64)
        self._valid = np.zeros(0, bool)
        self.exact_merges = self.proposals = 0

    # -- exact merging ---------------------------------------------------------------------------
    def merge(self, word: str) -> tuple[int, ...]:
        """The merge procedure itself (lowest rank first, leftmost on ties), by the library's two bare models."""
        found = self._ending.tokenize(word[:-1]) if word[-1] == _MARK else self._inner.tokenize(word)
        return tuple([t.id for t in found])

    # -- proposal and verification ---------------------------------------------------------------
    def _own(self, i: int) -> str:
        s = self.name[i]
        return s[: -len(END)] + _MARK if self.length[i] == len(s) - len(END) + 1 and s.endswith(END) else s

    def compatible(self, pairs: np.ndarray) -> np.ndarray:
        """For keys (left + 1) * 2^32 + right: is the pair compatible?  left 0 asks about the single token."""
        keys, back = np.unique(pairs, return_inverse=True)
        at = np.searchsorted(self._known, keys)
        new = keys[(at == len(self._known)) | (self._known[np.minimum(at, len(self._known) - 1)] != keys) if len(self._known) else np.ones(len(keys), bool)]
        if len(new):
            got = np.empty(len(new), bool)
            for n, key in enumerate(new.tolist()):
                left, right = key >> 32, key & 0xFFFFFFFF
                want = (left - 1, right) if left else (right,)
                got[n] = not (left and self._own(left - 1).endswith(_MARK)) and self.merge("".join(map(self._own, want))) == want
            if len(self._known) > _MAX_PAIRS:
                self._known, self._valid = self._known[:0], self._valid[:0]
                return self.compatible(pairs)
            known = np.concatenate([self._known, new])
            order = np.argsort(known)
            self._known, self._valid = known[order], np.concatenate([self._valid, got])[order]
        return self._valid[np.searchsorted(self._known, keys)][back]

    def encode_pretokens(self, words: list[str]) -> list[tuple[int, ...]]:
        """Ids of distinct pretokens, given in the byte alphabet with their end mark."""
        if not words:
            return []
        if not self.speculate:
            return [self.merge(w) for w in words]
        size = np.fromiter(map(len, words), np.int64, len(words))
        stop = np.cumsum(size)
        found = list(self._auto.iter_long("".join(words)))
        end = np.fromiter((e for e, _ in found), np.int64, len(found)) + 1
        tok = np.fromiter((i for _, i in found), np.int64, len(found))
        own = np.searchsorted(stop, end, "left")
        tiled = np.bincount(own, self.length[tok], len(words)) == size
        first = np.ones(len(tok), bool)
        first[1:] = own[1:] != own[:-1]
        key = tok.copy()
        pair = ~first
        key[pair] += (tok[np.flatnonzero(pair) - 1] + 1) << 32
        bad = ~self.compatible(key)
        single = ~self.compatible(tok)
        fine = tiled & (np.bincount(own, bad | single, len(words)) == 0)
        cuts = np.searchsorted(own, np.arange(len(words) + 1), "left").tolist()
        ids = tok.tolist()
        self.proposals += len(words)
        self.exact_merges += int((~fine).sum())
        return [tuple(ids[cuts[n] : cuts[n + 1]]) if ok else self.merge(w) for n, (w, ok) in enumerate(zip(words, fine.tolist()))]

    # -- words and pretokens ---------------------------------------------------------------------
    def _pretokenise(self, word: str) -> list[str | int]:
        """Pretokens of a word, as the library cuts it, and ids of special tokens."""
        if self._special_re and "<|" in word and self._special_re.search(word):
            out: list[str | int] = []
            for part in self._special_re.split(word):
                if part in self.special:
                    out.append(self.special[part])
                elif part:
                    out += self._pretokenise(part)
            return out
        if self._plain.fullmatch(word):
            return [p.translate(self._latin) + _MARK for p in self._cut.findall(word.lower())]
        return [p + _MARK for p, _ in self._library.pre_tokenizer.pre_tokenize_str(self._library.normalizer.normalize_str(word)) if p]

    def _units(self, buf: np.ndarray, off: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """Lower-cased bytes, starts and ends of units, which of them are odd words, and each text's first unit."""
        starts, ends, _ = K.spans(buf, off)
        low, kind = K.LOWER[buf], _KIND[buf]
        lead = np.flatnonzero(buf == LATIN_LEAD)
        trail = buf[lead + 1]
        upper = (trail < 0x9F) & (trail != TIMES)
        low[lead[upper] + 1] += 0x20
        kind[lead] = kind[lead + 1] = np.where((trail == TIMES) | (trail == DIVIDED), OTHER_KIND, LETTER_KIND)
        odd = np.unique(np.searchsorted(starts, np.flatnonzero(kind == ODD_KIND), "right") - 1)
        for lo, hi in zip(starts[odd].tolist(), ends[odd].tolist()):
            kind[lo:hi] = LETTER_KIND
            low[lo:hi] = buf[lo:hi]
        first = np.zeros(len(buf) + 1, bool)
        first[1:-1] = kind[1:] != kind[:-1]
        first[:-1] |= kind == DIGIT_KIND
        first[:-1] &= kind != SPACE_KIND
        first[starts] = True
        last = first.copy()
        last[ends] = True
        # A unit ends where the next one starts or where its word ends.
        begin = np.flatnonzero(first[:-1])
        last[begin[:1]] = False
        stop = np.flatnonzero(last)
        stop = stop[np.searchsorted(stop, begin, "right")] if len(begin) else stop[:0]
        strange = np.zeros(len(begin), bool)
        strange[np.searchsorted(begin, starts[odd])] = True
        return low, begin, stop, strange, np.searchsorted(begin, off, "left")

    def _learn(self, keys: np.ndarray, spans: list[tuple[int, int]], strange: list[bool], low: np.ndarray) -> np.ndarray:
        """Encode new units: the entries they get."""
        whole, latin = low.tobytes(), self._latin
        units: list[list[str | int]] = []
        for (lo, hi), odd in zip(spans, strange):
            text = whole[lo:hi].decode("utf-8", "replace")
            units.append(self._pretokenise(text) if odd else [(text if text.isascii() else text.translate(latin)) + _MARK])
        words = list(dict.fromkeys(p for own in units for p in own if isinstance(p, str)))
        found = dict(zip(words, self.encode_pretokens(words)))
        ids = [found[own[0]] if len(own) == 1 and isinstance(own[0], str) else tuple(i for p in own for i in (found[p] if isinstance(p, str) else (p,))) for own in units]
        names = self.name_bytes
        return self.units.add(keys, ids, [b" ".join([names[i] for i in own]) for own in ids] if self.texts else None)

    def slices(self, texts: pa.Array) -> Iterator[tuple[np.ndarray, np.ndarray]]:
        """For runs of whole texts: the entry of every unit that has tokens, and each text's first such unit."""
        for _, part in K.slices(texts):
            self.units.trim()
            low, begin, stop, strange, first = self._units(*K.raw(part))
            keys = K.span_hashes(low, begin, stop, lower=False)
            keys[strange] ^= _ODD
            keys, at, back = np.unique(keys, return_index=True, return_inverse=True)
            entry = self.units.find(keys)
            new = np.flatnonzero(entry < 0)
            if len(new):
                at = at[new]
                entry[new] = self._learn(keys[new], list(zip(begin[at].tolist(), stop[at].tolist())), strange[at].tolist(), low)
            own = entry[back]
            some = self.units.count[own] > 0
            if not some.all():
                first = np.concatenate([[0], np.cumsum(some)])[first]
                own = own[some]
            yield own, first

    def counts(self, texts: pa.Array) -> np.ndarray:
        """Number of ids of each text."""
        out = [np.zeros(0, np.int64)]
        for own, first in self.slices(texts):
            total = np.concatenate([[0], np.cumsum(self.units.count[own], dtype=np.int64)])
            out.append(np.diff(total[first]))
        return np.concatenate(out)

    def encode(self, texts: pa.Array) -> Iterator[tuple[bytes, int, bytes | None]]:
        """Per text: ids as little-endian unsigned 32-bit integers, their number, and the decoded text in UTF-8.

        The file has no decoder, so decoding joins the names of the tokens by a blank.
        """
        for own, first in self.slices(texts):
            count = self.units.count[own]
            flat = gathered(self.units.ids, self.units.start[own], count).astype("<u4", copy=False)
            at = np.concatenate([[0], np.cumsum(count, dtype=np.int64)])[first].tolist()
            names = self.units.text[own].tolist() if self.texts else None
            for n, (lo, hi) in enumerate(zip(first[:-1].tolist(), first[1:].tolist())):
                yield flat[at[n] : at[n + 1]].tobytes(), at[n + 1] - at[n], b" ".join(names[lo:hi]) if self.texts else None

    def decode(self, ids: np.ndarray) -> bytes:
        """The names of the tokens, joined by blanks."""
        names = self.name_bytes
        return b" ".join([names[i] for i in ids.tolist()])


@lru_cache(maxsize=2)
def codec(path: str, texts: bool = True) -> BpeCodec:
    """One codec per worker process and file.

    Without texts, for callers that only need ids or counts, every new pretoken is merged exactly.
    """
    return BpeCodec(path, texts, speculate=texts)


def encode_documents(docs: DataFrame, path: str) -> DataFrame:
    """doc_id, ids (binary, little-endian unsigned 32-bit), n_tokens, decoded: a narrow Arrow map, no shuffle."""

    def run(batches):
        c = codec(path)
        for b in batches:
            for lo, part in K.slices(b.column(1), 8 << 20):
                rows = list(c.encode(part))
                yield pa.RecordBatch.from_arrays(
                    [b.column(0).slice(lo, len(rows)), pa.array([r[0] for r in rows], pa.binary()), pa.array([r[1] for r in rows], pa.int64()), pa.array([r[2].decode() for r in rows], pa.string())],
                    ["doc_id", "ids", "n_tokens", "decoded"],
                )

    return docs.select("doc_id", "text").mapInArrow(run, "doc_id long, ids binary, n_tokens long, decoded string")


def digest_documents(docs: DataFrame, path: str) -> DataFrame:
    """doc_id, n_tokens, ids_sha256, decoded_sha256 of each document, hashed where it is encoded.

    The decoded text is made again from the ids alone, not from the text.
    """

    def run(batches):
        c = codec(path)
        for b in batches:
            rows = [(n, hashlib.sha256(ids).hexdigest(), hashlib.sha256(text).hexdigest()) for ids, n, text in c.encode(b.column(1))]
            yield pa.RecordBatch.from_arrays(
                [b.column(0), pa.array([r[0] for r in rows], pa.int64()), pa.array([r[1] for r in rows], pa.string()), pa.array([r[2] for r in rows], pa.string())],
                ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"],
            )

    return docs.select("doc_id", "text").mapInArrow(run, "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string")
