"""Near-duplicate groups by an exact Jaccard join on word shingles, light and heavy sets treated apart.

A document's set is that of its distinct five-word shingles.  Documents of equal sets are one node.

* Small sets (at most ``boundary`` shingles) enumerate fixed-size subsets: two sets of sizes s and t that
  reach the threshold share a subset of ceil(3(s + t) / 7) shingles (for 0.75), so they meet in its key.
* Larger sets, and small ones whose partners may be larger, are found in inverted lists of prefixes: in
  one global order of shingles, two similar sets share one of the first s - ceil(0.75 s) + 1.  The order
  puts frequent shingles last; their document frequencies are counted exactly, over all documents.
* The boundary is the one of least cost: keys enumerated against list entries scanned.

Lists of the same members (the shingles of one passage, say) are one list with a weight, so that a pair
that shares a passage meets once.  Lists are not expanded into all pairs.  Each member is first checked
against one head of its list; what is linked is merged, and only lists that still hold several components
are compared further, across components.  Members already in one component need no pair; all others get
theirs, so no component is missed.  Candidates pass exact bounds (sizes; parity bitmaps, whose Hamming
distance is at most the symmetric difference) inside the join, then an exact intersection.

Shingles are told apart by 64-bit hashes.  Defined results: null, empty and blank texts have an empty set
and no links; rows of equal text share a component; a null doc_id is its own row with a null component
unless it equals another; rows that repeat a doc_id are documents of their own, each with the least doc_id
that its own text reaches; extra columns are ignored; an empty table gives no rows.
"""

from __future__ import annotations

import itertools
import math
import zlib

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from treegrow.llm import textkernel as K
from treegrow.llm.common import cut, width
from treegrow.llm.components import components

NUM, DEN = 75, 100
TABLE_BITS = 24  # slots of the table of frequent shingles: 16 MB, whatever the corpus
FREQUENT = 1_000_000  # shingles it holds at most
LEAST_CLASS = 4  # a shingle is frequent from 2^4 documents on, or more if the table would overflow
BUFFER = 2_000_000
BITMAP_WORDS = 8
FIRST_LISTS = 16
SMALL = 20  # a larger set would enumerate tens of thousands of subsets, so the cost never chooses it
MOST_SLOT_BITS = 26  # of the map of wanted documents: 8 MB at most
RANGE_BYTES = 1 << 21  # of input whose shingles meet in one range

_RANGE_SCHEMA = "bucket int, kind int, a binary, b binary, c binary"


def overlap(s: int, t: int) -> int:
    """Least intersection of sets of sizes s and t that reach the threshold."""
    return -(-NUM * (s + t) // (NUM + DEN))


def prefix_length(s: np.ndarray) -> np.ndarray:
    return s - -(-NUM * s // DEN) + 1


def subset_sizes(s: int, boundary: int) -> list[int]:
    """Sizes of the subsets that a set of size s enumerates for partners of up to ``boundary`` shingles."""
    return sorted({overlap(s, t) for t in range(-(-NUM * s // DEN), min(boundary, DEN * s // NUM) + 1)})


def keys_of(s: int, boundary: int) -> int:
    return sum(math.comb(s, c) for c in subset_sizes(s, boundary))


def choose_boundary(sizes: np.ndarray, list_length: float) -> int:
    """Boundary of least cost, from the numbers of sets of each small size and the mean length of a list."""
    best, least = 0, math.inf
    for b in range(SMALL + 1):
        cost = 0.0
        for s in range(1, SMALL + 1):
            n = float(sizes[s])
            cost += n * keys_of(s, b) if s <= b else 0.0
            cost += n * int(prefix_length(np.int64(s))) * list_length if DEN * s // NUM > b else 0.0
        if cost < least:
            best, least = b, cost
    return best


def _node(own: np.ndarray) -> int:
    """64-bit identity of a set, from its sorted hashes and their number."""
    total = np.add.reduce(K.mix(own ^ np.uint64(0x5851F42D4C957F2D)), keepdims=True)
    return int(K.mix(total ^ np.uint64(len(own) << 40)).view(np.int64)[0])


def _parity(own: np.ndarray) -> bytes:
    bit = np.bincount((own & np.uint64(64 * BITMAP_WORDS - 1)).astype(np.int64), minlength=64 * BITMAP_WORDS) & 1
    return np.packbits(bit.astype(np.uint8)).tobytes()


def _log_ranges(docs: DataFrame) -> int:
    """Binary logarithm of the number of hash ranges: by the size of the input, and enough for all tasks."""
    size = int(str(docs._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))
    return max(6, min(24, (max(4 * width(docs.sparkSession), min(size, 1 << 60) // RANGE_BYTES) - 1).bit_length()))


def _keys(h: np.ndarray, r: int) -> tuple[np.ndarray, np.ndarray]:
    """Range (top r bits) and the next 32 bits of shingle hashes."""
    return (h >> np.uint64(64 - r)).astype(np.int64), ((h >> np.uint64(32 - r)) & np.uint64(0xFFFFFFFF)).astype(np.uint32)


def _slot(bucket: np.ndarray, low: np.ndarray) -> np.ndarray:
    return (K.mix((bucket.astype(np.uint64) << np.uint64(32)) | low.astype(np.uint64)) & np.uint64((1 << TABLE_BITS) - 1)).astype(np.int64)


def _batch(rows: list[tuple]) -> pa.RecordBatch:
    cols = list(zip(*rows)) or [()] * 5
    return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, (pa.int32(), pa.int32(), pa.binary(), pa.binary(), pa.binary()))], ["bucket", "kind", "a", "b", "c"])


def _statistics(docs: DataFrame, r: int) -> DataFrame:
    """One pass: kind 0 rows (documents: ids, nodes, sizes, parities), 1 (frequent shingles of a class), 2 (small sizes)."""

    def scan(batches):
        held: list[np.ndarray] = []
        small, total = np.zeros(SMALL + 1, np.int64), 0

        def flush():
            h, n = np.unique(np.concatenate(held), return_counts=True)
            held.clear()
            bucket, low = _keys(h, r)
            at = np.searchsorted(bucket, np.arange((1 << r) + 1))
            once = n == 1
            rows = []
            for k in range(1 << r):
                if (lo := at[k]) < (hi := at[k + 1]):
                    one = once[lo:hi]
                    rows.append((k, 1, low[lo:hi][one].tobytes(), low[lo:hi][~one].tobytes(), n[lo:hi][~one].astype(np.uint32).tobytes()))
            return _batch(rows)

        for b in batches:
            ids, nodes, sizes, bits = [], [], [], []
            for (_, part), at in zip(K.slices(b.column(1)), itertools.count()):
                for own in K.shingle_sets(part):
                    nodes.append(_node(own))
                    sizes.append(len(own))
                    bits.append(_parity(own))
                    if len(own) <= SMALL:
                        small[len(own)] += 1
                    if len(own):
                        held.append(own)
                        total += len(own)
                    if total >= BUFFER:
                        yield flush()
                        total = 0
            ids = b.column(0).to_pylist()
            known = np.array([i is not None for i in ids], bool)
            head = np.stack([np.array([i or 0 for i in ids], np.int64), np.array(nodes, np.int64), np.array(sizes, np.int64), known.astype(np.int64)], 1) if ids else np.zeros((0, 4), np.int64)
            yield _batch([(-1 - (zlib.crc32(head[lo : lo + 1].tobytes()) & ((1 << r) - 1)), 0, head[lo : lo + 500].tobytes(), b"".join(bits[lo : lo + 500]), b"") for lo in range(0, len(ids), 500)])
        if held:
            yield flush()
        yield _batch([(-1, 2, small.tobytes(), b"", b"")])

    def count(rows: pd.DataFrame) -> pd.DataFrame:
        own = rows[rows.kind == 1]
        rest = rows[rows.kind != 1]
        if not len(own):
            return rest
        one = np.frombuffer(b"".join(own.a), np.uint32)
        many, n = np.frombuffer(b"".join(own.b), np.uint32), np.frombuffer(b"".join(own.c), np.uint32)
        low, back = np.unique(np.concatenate([one, many]), return_inverse=True)
        df = np.bincount(back, np.concatenate([np.ones(len(one)), n]), len(low)).astype(np.int64)
        grade = np.frexp(df)[1] - 1  # floor of the binary logarithm
        out = [(int(own.bucket.iloc[0]), 1, low[grade == g].tobytes(), bytes([min(g, 255)]), str(int((grade == g).sum())).encode()) for g in np.unique(grade[grade >= LEAST_CLASS]).tolist()]
        out.append((int(own.bucket.iloc[0]), 3, np.array([df.sum(), len(df)], np.int64).tobytes(), b"", b""))
        return pd.concat([rest, pd.DataFrame(out, columns=["bucket", "kind", "a", "b", "c"])])

    return docs.select("doc_id", "text").mapInArrow(scan, _RANGE_SCHEMA).groupBy("bucket").applyInPandas(count, _RANGE_SCHEMA)


def _documents(stats: DataFrame) -> DataFrame:
    """doc_id, node, n, w0..w7 from the kind 0 rows."""

    def open_rows(batches):
        for b in batches:
            for a, bits in zip(b.column(0).to_pylist(), b.column(1).to_pylist()):
                head = np.frombuffer(a, np.int64).reshape(-1, 4)
                words = np.frombuffer(bits, np.int64).reshape(-1, BITMAP_WORDS)
                yield pa.RecordBatch.from_arrays(
                    [pa.array(head[:, 0], mask=head[:, 3] == 0), pa.array(head[:, 1]), pa.array(head[:, 2]), *(pa.array(words[:, k]) for k in range(BITMAP_WORDS))],
                    ["doc_id", "node", "n", *(f"w{k}" for k in range(BITMAP_WORDS))],
                )

    return stats.where("kind = 0").select("a", "b").mapInArrow(open_rows, "doc_id long, node long, n long, " + ", ".join(f"w{k} long" for k in range(BITMAP_WORDS)))


def _frequent_table(stats: DataFrame) -> np.ndarray:
    """Slot -> binary logarithm of the document frequency for the most frequent shingles, 0 for the others."""
    grades = stats.where("kind = 1").groupBy("b").agg(F.sum(F.col("c").cast("string").cast("long")).alias("n")).collect()  # 60 rows at most
    sizes = {r["b"][0]: r["n"] for r in grades}
    least, held = 256, 0
    for g in sorted(sizes, reverse=True):
        if held + sizes[g] > FREQUENT:
            break
        least, held = g, held + sizes[g]
    table = np.zeros(1 << TABLE_BITS, np.uint8)
    wanted = stats.where((F.col("kind") == 1) & (F.conv(F.hex("b"), 16, 10).cast("int") >= least)).select("bucket", "a", "b")
    for bucket, low, g in zip(*(c.to_pylist() for c in wanted.toArrow().columns)):  # FREQUENT shingles at most
        low = np.frombuffer(low, np.uint32)
        np.maximum.at(table, _slot(np.full(len(low), bucket, np.int64), low), g[0])
    return table


def _postings(docs: DataFrame, table: np.ndarray, boundary: int, r: int) -> DataFrame:
    """token, node: the lists that hold two nodes at least (and all lists of frequent shingles and of subsets)."""
    sent = docs.sparkSession.sparkContext.broadcast(table)

    def scan(batches):
        table = sent.value
        lows: list[np.ndarray] = []
        nodes: list[np.ndarray] = []
        wide: list[tuple[np.ndarray, np.ndarray]] = []
        total = 0

        def flush():
            rows = []
            if lows:
                h, node = np.concatenate(lows), np.concatenate(nodes)
                order = np.argsort(h)
                h, node = h[order], node[order]
                bucket, low = _keys(h, r)
                at = np.searchsorted(bucket, np.arange((1 << r) + 1))
                rows += [(k, 1, low[at[k] : at[k + 1]].tobytes(), node[at[k] : at[k + 1]].tobytes(), b"") for k in range(1 << r) if at[k] < at[k + 1]]
            if wide:
                h, node = (np.concatenate(c) for c in zip(*wide))
                pair = np.unique(np.stack([h.view(np.int64), node], 1), axis=0)
                rows += [(-1 - ((lo // 500 + len(pair)) & ((1 << r) - 1)), 0, pair[lo : lo + 500].tobytes(), b"", b"") for lo in range(0, len(pair), 500)]
            lows.clear(), nodes.clear(), wide.clear()
            return _batch(rows)

        for b in batches:
            for _, part in K.slices(b.column(0)):
                for own in K.shingle_sets(part):
                    s = len(own)
                    if not s:
                        continue
                    node = _node(own)
                    if s <= boundary:
                        keys = np.array([np.add.reduce(K.mix(np.array(sub, np.uint64))) ^ np.uint64(c) for c in subset_sizes(s, boundary) for sub in itertools.combinations(own, c)], np.uint64)
                        wide.append((K.mix(keys), np.full(len(keys), node)))
                        total += len(keys)
                    if DEN * s // NUM > boundary:
                        grade = table[_slot(*_keys(own, r))]
                        p = int(prefix_length(np.int64(s)))
                        first = np.flatnonzero(grade == 0)[:p]
                        lows.append(own[first])
                        nodes.append(np.full(len(first), node))
                        if len(first) < p:
                            last = np.flatnonzero(grade)
                            last = last[np.lexsort((own[last], grade[last]))][: p - len(first)]
                            wide.append((own[last], np.full(len(last), node)))
                        total += p
                    if total >= BUFFER:
                        yield flush()
                        total = 0
        if total:
            yield flush()

    def shared(rows: pd.DataFrame) -> pd.DataFrame:
        own = rows[rows.kind == 1]
        out = [np.frombuffer(a, np.int64).reshape(-1, 2) for a in rows[rows.kind == 0].a]
        if len(own):
            low, node = np.frombuffer(b"".join(own.a), np.uint32), np.frombuffer(b"".join(own.b), np.int64)
            order = np.lexsort((node, low))
            low, node = low[order], node[order]
            new = np.ones(len(low), bool)
            new[1:] = (low[1:] != low[:-1]) | (node[1:] != node[:-1])
            low, node = low[new], node[new]
            _, back, n = np.unique(low, return_inverse=True, return_counts=True)
            many = n[back] > 1
            out.append(np.stack([(np.int64(own.bucket.iloc[0]) << 32) | low[many].astype(np.int64), node[many]], 1))
        both = np.concatenate(out or [np.zeros((0, 2), np.int64)])
        return pd.DataFrame({"token": both[:, 0], "node": both[:, 1]})

    return docs.select("text").mapInArrow(scan, _RANGE_SCHEMA).groupBy("bucket").applyInPandas(shared, "token long, node long")


def _near(a: str, b: str):
    """Exact bounds on two nodes' columns: sizes, and Hamming distance of parities <= symmetric difference allowed."""
    size = (F.col(f"{a}.n") * DEN >= F.col(f"{b}.n") * NUM) & (F.col(f"{b}.n") * DEN >= F.col(f"{a}.n") * NUM)
    apart = sum((F.bit_count(F.col(f"{a}.w{k}").bitwiseXOR(F.col(f"{b}.w{k}"))) for k in range(BITMAP_WORDS)), F.lit(0))
    return size & (apart * (NUM + DEN) <= (F.col(f"{a}.n") + F.col(f"{b}.n")) * (DEN - NUM))


def _digests(docs: DataFrame, wanted: DataFrame, digest) -> DataFrame:
    """node, own: ``digest`` of the shingle sets of the wanted documents (and of few others that share a slot)."""
    bits = max(16, min(MOST_SLOT_BITS, (16 * wanted.count()).bit_length()))
    slot = F.pmod(F.xxhash64("doc_id", F.lit(3)), F.lit(1 << bits)).cast("int")
    words = wanted.select(slot.alias("s")).groupBy(F.shiftright("s", 6).alias("word")).agg(F.bit_or(F.expr("shiftleft(1L, s & 63)")).alias("bits")).toArrow()
    hits = np.zeros(1 << bits - 6, np.int64)
    hits[words["word"].to_numpy()] = words["bits"].to_numpy()  # 2^(MOST_SLOT_BITS - 6) rows at most
    sent = docs.sparkSession.sparkContext.broadcast(hits)

    def scan(batches):
        known = sent.value
        for b in batches:
            at = b.column(0).to_numpy()
            own = b.filter(pa.array((known[at >> 6] >> (at & 63) & 1).astype(bool)))
            for _, part in K.slices(own.column(1), 1 << 20):
                sets = list(K.shingle_sets(part))
                yield pa.RecordBatch.from_arrays([pa.array([_node(s) for s in sets], pa.int64()), pa.array([digest(s) for s in sets], pa.binary())], ["node", "own"])

    return docs.where(F.col("doc_id").isNotNull()).select(slot.alias("s"), "text").mapInArrow(scan, "node long, own binary")


def _whole(own: np.ndarray) -> bytes:
    """All hashes, sorted."""
    return own.astype("<u8", copy=False).tobytes()


def _wide_parity(own: np.ndarray) -> bytes:
    """The set's size and an 8192-bit parity map."""
    bit = np.bincount((own & np.uint64(8191)).astype(np.int64), minlength=8192) & 1
    return np.int64(len(own)).tobytes() + np.packbits(bit.astype(np.uint8)).tobytes()


def _may_link(x: bytes, y: bytes) -> bool:
    """Exact bound: the maps' Hamming distance is at most the symmetric difference."""
    m, n = np.frombuffer(x[:8], np.int64)[0], np.frombuffer(y[:8], np.int64)[0]
    apart = int(np.bitwise_count(np.frombuffer(x[8:], np.uint64) ^ np.frombuffer(y[8:], np.uint64)).sum())
    return apart * (NUM + DEN) <= (m + n) * (DEN - NUM)


def _links(x: bytes, y: bytes) -> bool:
    a, b = sorted((np.frombuffer(x, "<u8"), np.frombuffer(y, "<u8")), key=len)
    both = int((b[np.minimum(np.searchsorted(b, a), len(b) - 1)] == a).sum())
    return DEN * both >= NUM * (len(a) + len(b) - both)


def _held(pairs: DataFrame, digests: DataFrame, test) -> DataFrame:
    """Those of (a, b) whose digests pass the test; the digests are dealt out once and used for both sides."""

    def check(batches):
        for b in batches:
            keep = [test(x.as_py(), y.as_py()) for x, y in zip(b.column(2), b.column(3))]
            yield b.select(["a", "b"]).filter(pa.array(keep, pa.bool_()))

    left, right = digests.select(F.col("node").alias("a"), F.col("own").alias("x")), digests.select(F.col("node").alias("b"), F.col("own").alias("y"))
    return cut(pairs.join(left, "a").join(right, "b").select("a", "b", "x", "y").mapInArrow(check, "a long, b long").distinct())


def _merged(lists: DataFrame) -> DataFrame:
    """token, node, weight: of the lists of the same members one stays, with their number."""
    marks = [F.sum(F.xxhash64("node", F.lit(k)).cast("decimal(38,0)")).alias(f"m{k}") for k in range(2)]
    one = lists.groupBy("token").agg(F.count("*").alias("size"), *marks).where("size > 1")
    first = one.groupBy("size", "m0", "m1").agg(F.min("token").alias("token"), F.count("*").alias("weight")).select("token", "weight")
    return lists.join(first, "token")


def _pairs_of(lists: DataFrame, pick: str, bits: DataFrame, seen: DataFrame | None) -> DataFrame:
    """Each member with one head: of the lists' members of least ``pick`` in other components, the one it shares
    most lists with among those within the exact bounds."""
    heads = lists.groupBy("token").agg(F.min_by(F.struct("node", "component"), pick).alias("head"), F.min("component").alias("x"), F.max("component").alias("y")).where("x <> y")
    met = lists.join(heads, "token").where("component <> head.component").groupBy(F.col("node").alias("a"), F.col("head.node").alias("b")).agg(F.sum("weight").alias("met"))
    if seen is not None:
        met = met.join(seen, ["a", "b"], "left_anti")
    both = met.join(bits.alias("p"), F.col("a") == F.col("p.node")).join(bits.alias("q"), F.col("b") == F.col("q.node"))
    return both.where(_near("p", "q")).groupBy("a").agg(F.min_by("b", F.struct(-F.col("met"), F.col("b"))).alias("b"))


def _linked(pairs: DataFrame, docs: DataFrame, node: DataFrame, coarse: bool = False) -> DataFrame:
    """The pairs that reach the threshold; only the documents of these pairs are read into sets."""
    pairs = cut(pairs)
    for digest, test in (((_wide_parity, _may_link),) if coarse else ()) + ((_whole, _links),):
        if pairs.isEmpty():
            return pairs
        ends = pairs.select(F.col("a").alias("node")).unionAll(pairs.select(F.col("b").alias("node"))).distinct()
        wanted = cut(ends.join(node.select("node", "doc_id"), "node").select("doc_id"))
        pairs = _held(pairs, _digests(docs, wanted, digest), test)
    return pairs


def near_duplicates(docs: DataFrame, rounds: int = 2) -> DataFrame:
    """doc_id, n_shingles, component_id for every row of ``docs``."""
    r = _log_ranges(docs)
    stats = cut(_statistics(docs, r))
    own = cut(_documents(stats))
    small = sum((np.frombuffer(x["a"], np.int64) for x in stats.where("kind = 2").select("a").collect()), np.zeros(SMALL + 1, np.int64))
    total = sum((np.frombuffer(x["a"], np.int64) for x in stats.where("kind = 3").select("a").collect()), np.zeros(2, np.int64))
    boundary = choose_boundary(small, total[0] / max(1, total[1]))
    words = [f"w{k}" for k in range(BITMAP_WORDS)]
    node = own.where("n > 0").groupBy("node").agg(F.min("doc_id").alias("doc_id"), F.first("n").alias("n"), *(F.first(w).alias(w) for w in words))
    bits = node.drop("doc_id")
    lists = cut(_merged(_postings(docs, _frequent_table(stats), boundary, r)))

    placed, links, found, tried = lists.withColumn("component", F.col("node")), None, None, None
    for k in range(rounds):  # hook members on one head a list, another head each round
        new = cut(_pairs_of(placed.withColumn("pick", F.xxhash64("node", F.lit(k))), "pick", bits, tried))
        tried = new if tried is None else tried.unionAll(new)
        more = _linked(new, docs, node)
        if links is not None and more.isEmpty():
            break
        links = more if links is None else links.unionAll(more)
        found = components(links)
        placed = cut(lists.join(found, "node", "left").withColumn("component", F.coalesce("component", "node")))

    mixed = placed.groupBy("token").agg(F.min("component").alias("x"), F.max("component").alias("y")).where("x <> y").select("token")
    rest = placed.join(mixed, "token", "left_semi")
    first = rest.groupBy("node").agg(F.slice(F.sort_array(F.collect_list("token")), 1, FIRST_LISTS).alias("first"))  # a node's lists are fewer than its shingles
    rest = rest.join(first, "node").join(bits, "node")
    once = F.array_min(F.array_intersect("a.first", "b.first"))  # a pair is not made again in a list after the first that it is known to share
    unlike = (F.col("a.token") == F.col("b.token")) & (F.col("a.component") < F.col("b.component")) & _near("a", "b")
    across = rest.alias("a").join(rest.alias("b"), unlike & (F.coalesce(once, F.col("a.token")) >= F.col("a.token")))
    pairs = across.select(F.col("a.node").alias("a"), F.col("b.node").alias("b")).distinct()
    pairs = pairs.join(tried, ["a", "b"], "left_anti").join(tried.select(F.col("a").alias("b"), F.col("b").alias("a")), ["a", "b"], "left_anti")
    more = _linked(pairs, docs, node, coarse=True)
    if not more.isEmpty():
        found = components(links.unionAll(more))

    labelled = cut(own.select("doc_id", "n", "node").join(found, "node", "left").withColumn("component", F.coalesce("component", "node")))
    first = labelled.where("n > 0").groupBy("component").agg(F.min("doc_id").alias("component_id"))
    joined = labelled.join(first, "component", "left")
    return joined.select("doc_id", F.col("n").alias("n_shingles"), F.when(F.col("n") > 0, F.col("component_id")).otherwise(F.col("doc_id")).alias("component_id"))
