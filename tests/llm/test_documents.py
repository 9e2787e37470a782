"""Document operators against brute force: lines, secrets, near duplicates, toxicity, resampling."""

import collections
import hashlib
import itertools
import random
import re

from pyspark.sql import functions as F

from treegrow.llm import jaccard, lines, resampling, secrets, toxicity
from treegrow.llm.components import components


def test_components(spark):
    links = spark.createDataFrame([(1, 2), (2, 3), (5, 4), (7, 6), (6, 8), (8, 3), (9, 9)], "a long, b long")
    assert dict(tuple(r) for r in components(links).collect()) == {1: 1, 2: 1, 3: 1, 6: 1, 7: 1, 8: 1, 4: 4, 5: 4}
    assert components(links.where("a > 100")).count() == 0


def groups_by_force(rows):
    sets = {}
    for doc, text in rows:
        w = re.findall(r"[^\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m.group().lower(), text or ""))
        sets.setdefault(doc, frozenset(tuple(w[i : i + 5]) for i in range(len(w) - 4)) if len(w) >= 5 else frozenset([tuple(w)] if w else []))
    label = {d: d for d in sets}
    todo = True
    while todo:
        todo = False
        for a in sets:
            for b in sets:
                if a < b and sets[a] and sets[b] and label[a] != label[b]:
                    both = len(sets[a] & sets[b])
                    if 100 * both >= 75 * (len(sets[a]) + len(sets[b]) - both):
                        label[a] = label[b] = min(label[a], label[b])
                        todo = True
    return {d: (len(s), label[d]) for d, s in sets.items()}


def test_near_duplicates(spark, sf, docs, none):
    real = spark.read.parquet(f"{sf}/documents.parquet").where("doc_id < 60").select("doc_id", "text")
    words = [f"w{i}" for i in range(60)]
    made = [(1000 + k, " ".join(words[:k] + ["new"] + words[k + 1 :])) for k in range(0, 60, 6)] + [(2000 + k, " ".join(words[: 6 + k])) for k in range(7)] + [(3000, " "), (3001, None), (3002, "a B c"), (3003, "A b C")]
    both = real.unionByName(spark.createDataFrame(made, "doc_id long, text string")).withColumn("token", F.lit(1)).cache()
    want = groups_by_force([tuple(r) for r in both.select("doc_id", "text").collect()])
    got = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in jaccard.near_duplicates(both).collect()}
    assert got == want
    assert jaccard.near_duplicates(none).count() == 0


def test_boundary_costs():
    assert jaccard.subset_sizes(12, 12) == [9, 10, 11] and jaccard.overlap(7, 7) == 6
    sizes = jaccard.np.zeros(jaccard.SMALL + 1, int)
    sizes[5] = 100
    assert jaccard.choose_boundary(sizes, 50.0) >= 5 and jaccard.choose_boundary(sizes, 0.01) < jaccard.SMALL


def test_line_groups(spark, docs, none):
    long = " ".join(f"word{i:03d}" for i in range(200))
    rows = [(10, long + "\nkeep me"), (11, long.replace("word100", "word999") + "\nkeep me"), (12, long.upper() + "!"), (13, "an unrelated line with quite other words in it\n\n"), (14, "v. 12 of this template line was made\nv. 98 of this template line was made")]
    df = spark.createDataFrame([(*r, 0, "x") for r in rows], "doc_id long, text string, n_chars long, h string")
    got = {(r["doc_id"], r["line_no"]): (r["group_id"], r["keep"]) for r in lines.line_groups(df).collect()}
    assert got[(10, 0)][1] and not got[(12, 0)][1] and got[(10, 0)][0] == got[(12, 0)][0]
    assert got[(14, 0)][1] and not got[(14, 1)][1] and got[(13, 0)][1]
    assert (10, 1) not in got
    out = {r["doc_id"]: r["text"] for r in lines.drop_repeated_lines(df).collect()}
    assert 12 not in out and out[10].endswith("keep me") and out[14].count("template") == 1
    assert lines.line_groups(none).count() == 0
    left = {r["doc_id"] for r in lines.drop_repeated_lines(docs).collect()}
    assert {1, 2, 3, 5, 6, 7} <= left


def test_line_similarity_over_characters(spark):
    nine = "several weathered travellers crossed another mountain before reaching shelter"
    many = " ".join(f"some{c}thing" for c in "abcdefghijklmno")
    rows = [(1, nine), (2, nine.replace("crossed", "crissed")), (3, many), (4, many.replace("somebthing", "somebthung").replace("someething", "somexthing")), (5, nine.replace("travellers crossed", "cats saw"))]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    known = lines.split_lines(df).select("doc_id", "row", "line_no", F.xxhash64("norm").alias("h")).cache()
    at = {r["doc_id"]: r["h"] for r in known.collect()}
    pairs = spark.createDataFrame([(at[1], at[2]), (at[3], at[4]), (at[1], at[5])], "a long, b long")
    assert {tuple(r) for r in lines._similar(pairs, known, df).collect()} == {(at[1], at[2]), (at[3], at[4])}


def edits(a, b):
    row = list(range(len(b) + 1))
    for i, x in enumerate(a, 1):
        last, row[0] = row[0], i
        for j, y in enumerate(b, 1):
            last, row[j] = row[j], min(row[j] + 1, row[j - 1] + 1, last + (x != y))
    return row[-1]


def test_line_recall_by_force(spark):
    draw = random.Random(3)
    letters = "abcdefghijklmnopqrstuvwxyz"
    rows, close = [], []
    for size in (24, 42, 60, 150, 400):
        for rate in (0.02, 0.05, 0.1):
            for _ in range(20):
                a = " ".join("".join(draw.choices(letters, k=draw.randint(2, 8))) for _ in range(size))[:size].rstrip()
                b = list(a)
                for at in draw.sample([i for i, c in enumerate(a) if c != " "], max(1, int(rate * len(a)))):
                    b[at] = draw.choice(letters)
                b = "".join(b)
                if a != b and edits(a, b) <= len(a) // 10:
                    close.append((size, rate, len(rows), len(rows) + 1))
                rows += [(len(rows), a), (len(rows) + 1, b)]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    got = {r["doc_id"]: r["group_id"] for r in lines.line_groups(df).collect()}
    found = collections.defaultdict(list)
    for size, rate, a, b in close:
        found[size, rate].append(got.get(a, -1) == got.get(b, -2))
    share = {k: sum(v) / len(v) for k, v in found.items()}
    print({k: (round(share[k], 2), len(v)) for k, v in found.items()})
    assert all(x >= (0.6 if rate == 0.1 else 0.9) for (_, rate), x in share.items())
    members = collections.defaultdict(set)
    for d, g in got.items():
        members[g].add(d // 2)
    assert all(len(m) == 1 for m in members.values())


def test_short_and_unspaced_lines(spark):
    wide = "春眠不覚暁処処聞啼鳥夜来風雨声花落知多少春眠不覚暁処処聞啼鳥"
    df = spark.createDataFrame([(1, "keep me\n" + wide), (2, "Keep me!\n" + wide.replace("風", "雪", 1)), (3, "---\n---\nkeep it")], "doc_id long, text string")
    got = {(r["doc_id"], r["line_no"]): (r["group_id"], r["keep"]) for r in lines.line_groups(df, short=True).collect()}
    assert got[(1, 0)][0] == got[(2, 0)][0] and got[(1, 0)][1] and not got[(2, 0)][1]
    assert got[(1, 1)][0] == got[(2, 1)][0] and got[(1, 1)][1] and not got[(2, 1)][1]
    assert got[(3, 2)][1] and (3, 0) not in got and (3, 1) not in got


def test_simhash_by_force(spark):
    text = "alpha beta gamma delta epsilon zeta"
    df = spark.createDataFrame([(1, text)], "doc_id long, text string")
    got = lines.simhashes(lines.split_lines(df)).first()["sim"]
    hashes = [r[0] for r in spark.createDataFrame([(w,) for w in text.split()], "w string").select(F.xxhash64("w")).collect()]
    want = sum(1 << b for b in range(63) if 2 * sum(h >> b & 1 for h in hashes) > len(hashes))
    assert got == want


def secrets_by_force(text):
    text = text or ""
    out = []
    for m in re.finditer(r"(?ai:(password|passwd|secret|token|api_?key))[\"']?\x20*[:=]\x20*[\"']?([A-Za-z0-9+/_.=-]+)", text):
        if len(m.group(2)) >= 6:
            out.append((m.start(), 0, m.end(), "assign"))
    for order, kind, pattern, least in ((1, "access", r"AKIA[A-Z0-9]+", 20), (2, "hex", r"[0-9a-f]+", 24)):
        out += [(m.start(), order, m.end(), kind) for m in re.finditer(pattern, text) if len(m.group()) >= least]
    return sorted(out)


def test_secrets(spark, sf, docs, none):
    extra = [(100, "\U0001f600 Secret=token:abcdefg API_KEY: 'abc' apikey=\"zzzzzz\" AKIA" + "A" * 16 + " " + "0f" * 12), (101, "secret=token=abcdef password = hunter2secret"), (102, "password=hunter2secret")]
    df = docs.select("doc_id", "text", "source").unionByName(spark.createDataFrame([(*r, f"s{r[0]}") for r in extra], "doc_id long, text string, source string"))
    df = df.unionByName(spark.read.parquet(f"{sf}/documents.parquet").select((F.col("doc_id") + 10_000).alias("doc_id"), "text", "source")).cache()
    texts = collections.defaultdict(list)
    for r in df.collect():
        texts[r["doc_id"]].append(r["text"])
    for r in secrets.scan(df).collect():
        found = [secrets_by_force(t) for t in texts[r["doc_id"]]]
        digests = [hashlib.sha256(",".join(f"{k}:{a}:{b}" for a, _, b, k in x).encode()).hexdigest() for x in found]
        assert r["base_sha256"] in digests
        x = found[digests.index(r["base_sha256"])]
        assert (r["n_assign"], r["n_access"], r["n_hex"]) == tuple(sum(y[1] == k for y in x) for k in range(3))
    verdict = {r["doc_id"]: (r["n_live"], r["n_copied"]) for r in secrets.scan(df.where("doc_id < 1000")).collect()}
    assert verdict[102] == (0, 1) and verdict[100][0] >= 3
    assert secrets.scan(none).count() == 0
    masked = {r["doc_id"]: r["text"] for r in secrets.redact(spark.createDataFrame([(100, extra[0][1], "s", 1), (7, None, None, None)], "doc_id long, text string, source string, n_chars long")).collect()}
    assert "zzzzzz" not in masked[100] and masked[7] is None


def test_grammar():
    assert toxicity.compose("--I") == [(2, "I")] and toxicity.compose("G-I") == [(2, "Ig")]
    assert toxicity.compose("N-I") == [(2, "In")] and toxicity.compose("RNGI") == [(3, "Ignr")]
    assert toxicity.compose("T-") == [] and toxicity.compose("TG") == [(0, "Tg")] and toxicity.compose("N----I") == [(5, "I")]


def clause_by_hand(clause):
    """The patterns by the rules themselves, one position at a time."""
    out = []
    for i, c in enumerate(clause):
        if c == "I" or (c == "T" and "G" in clause):
            out.append((i, c + "g" * ("G" in clause) + "n" * ("N" in clause[max(0, i - 3) : i]) + "r" * ("R" in clause[:i])))
    return out


def test_composed_transducers_by_force():
    for size in range(7):
        for clause in itertools.product("-GNRIT", repeat=size):
            assert toxicity.compose("".join(clause)) == clause_by_hand("".join(clause)), clause


def auc(rows):
    """Share of (toxic, clean) pairs that the score orders right."""
    toxic, clean = ([s for s, y in rows if y == k] for k in (1, 0))
    return sum((a > b) + 0.5 * (a == b) for a in toxic for b in clean) / (len(toxic) * len(clean))


def test_toxicity_held_out(spark):
    sf = "/root/testdata/sf0.1"
    df, labels = spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/labels.parquet")
    got = toxicity.score(df, toxicity.fit(df, labels)).join(labels, "doc_id").where("held_out and toxic is not null").select("score", "toxic").collect()
    assert len(got) > 300 and auc([tuple(r) for r in got]) > 0.9  # 0.94 when written, of 97 toxic rows


def test_toxicity(spark, sf, docs, none):
    words = [f"plain{i}" for i in range(300)]
    rows, marks = [], []
    for i in range(400):
        bad = i % 4 == 0
        rows.append((i, " ".join(words[(i * 7 + j) % 300] for j in range(30)) + (f" you vilethingx{i % 9} ." if bad else " ."), "en", "s", 0))
        marks.append((i, 1, int(bad)))
    df = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long")
    labels = spark.createDataFrame([*marks, (None, 1, 1), (3, None, None), (5, 1, 0)], "doc_id long, quality int, toxic int")
    g = toxicity.fit(df, labels)
    got = toxicity.score(df, g).collect()
    assert all(r["predicted"] == (r["doc_id"] % 4 == 0) for r in got)
    assert toxicity.keep_clean(df, g).count() == 300
    edge = toxicity.score(docs, g).collect()
    assert len(edge) == 8 and all(0 <= r["score"] <= 1 for r in edge)
    blank = toxicity.fit(df, labels.where("false"))
    assert {r["score"] for r in toxicity.score(docs, blank).collect()} == {0.0} and toxicity.score(none, g).count() == 0


def test_threat_only(spark):
    words = [f"plain{i}" for i in range(300)]
    threats = ["we will kill you tonight .", "they shall hurt your family .", "i want to destroy them ."]
    calm = ["a way to kill time .", "never will we kill you .", "do not hurt yourself .", "to destroy an old wall ."]
    rows, marks = [], []
    for i in range(400):
        bad = i % 4 == 0
        rows.append((i, " ".join(words[(i * 7 + j) % 300] for j in range(30)) + " . " + (threats[i % 3] if bad else calm[i % 4])))
        marks.append((i, int(bad)))
    df = spark.createDataFrame(rows, "doc_id long, text string")
    labels = spark.createDataFrame(marks, "doc_id long, toxic int")
    g = toxicity.fit(df, labels)
    new = [(1000, "I will kill you tonight"), (1001, "I will not kill you"), (1002, "It helps to kill time"), (1003, "(I will 'KILL' her!)"), (1004, "ich werde dich töten")]
    both = {r["doc_id"]: r["predicted"] for r in toxicity.score(spark.createDataFrame(new, "doc_id long, text string"), toxicity.Grammar(shift=g.shift, base=g.base, threats=g.threats, fitted=True)).collect()}
    assert both == {1000: 1, 1001: 0, 1002: 0, 1003: 1, 1004: 1}
    got = {r["doc_id"]: r["predicted"] for r in toxicity.score(spark.createDataFrame(new, "doc_id long, text string"), g).collect()}
    assert got[1000] == 1 and got[1002] == 0
    often = spark.createDataFrame([(i, f"{w} die {v} sie oder") for i, (w, v) in enumerate(zip(words, words[1:]))], "doc_id long, text string")
    g = toxicity.fit(often, spark.createDataFrame([(i, 0) for i in range(299)], "doc_id long, toxic int"))
    assert not len(g.stems) and toxicity.keep_clean(often, g).count() == 299 and toxicity.keep_clean(spark.createDataFrame(new[:1], "doc_id long, text string"), g).count() == 0


def test_resampling(spark, docs, none):
    labels = spark.createDataFrame([(1, 1, 0), (4, 1, 0), (6, 0, 0)], "doc_id long, quality int, toxic int")
    got = resampling.resample(docs, labels, keep=0.5).collect()
    assert sum(r["selected"] for r in got) == 4
    top = sorted((-r["gumbel_key"], r["doc_id"]) for r in got)[:4]
    assert sorted(r["doc_id"] for r in got if r["selected"]) == sorted(d for _, d in top)
    assert {r["log_weight"] for r in got if r["doc_id"] in (2, 3)} == {0.0}
    assert resampling.resample(none, labels).count() == 0


def test_components_joined_on_equal_those_made_anew(spark):
    import random

    draw = random.Random(5)
    links = [(draw.randrange(300), draw.randrange(300)) for _ in range(260)]
    first, second = links[:150], links[150:]
    frames = [spark.createDataFrame(part, "a long, b long") for part in (first, second)]
    found = lines._joined(lines._joined(None, frames[0]), frames[1])
    least = list(range(300))

    def root(n):
        while least[n] != n:
            n = least[n]
        return n

    for a, b in links:
        a, b = root(a), root(b)
        least[max(a, b)] = min(a, b)
    want = {n: root(n) for a, b in links if a != b for n in (a, b)}
    got = [(r["node"], r["component"]) for r in found.collect()]
    assert len(got) == len(dict(got))
    assert {n: c for n, c in got if n in want} == want and all(n == c for n, c in got if n not in want)


def test_no_candidate_of_lines_is_left_out(spark, monkeypatch):
    """Every two similar lines that meet in a key end in one group, also where no head of a round is similar to either."""
    rng = random.Random(11)
    word = lambda: "".join(rng.choice("abcdefghijklmnop") for _ in range(rng.randint(4, 9)))
    phrases = [" ".join(word() for _ in range(9)) for _ in range(4)]
    texts = []
    for _ in range(90):
        line = f"{rng.choice(phrases)} {rng.choice(phrases)} " + " ".join(word() for _ in range(6))
        texts += [line, line[:-1] + "z", line[:-8] + "q" + line[-7:]][: rng.randint(1, 3)]
    df = spark.createDataFrame([(i, t) for i, t in enumerate(texts)], "doc_id long, text string")
    seen = lines.sketches(lines.split_lines(df)).where("h is not null")
    keys = F.concat(*(F.coalesce(F.when(F.col(f).isNotNull(), lines.pair_keys(f)), F.array().cast("array<bigint>")) for f in lines.FAMILIES))
    met = collections.defaultdict(set)
    for r in seen.select("doc_id", F.explode(keys).alias("key")).collect():
        met[r["key"]].add(r["doc_id"])
    pairs = {p for ids in met.values() for p in itertools.combinations(sorted(ids), 2)}
    known = seen.select("doc_id", "h", "n", *lines.FAMILIES).cache()
    both = spark.createDataFrame(sorted(pairs), "x long, y long").join(known.alias("p"), F.col("x") == F.col("p.doc_id")).join(known.alias("q"), (F.col("y") == F.col("q.doc_id")) & lines._close("p", "q"))
    own = df.select("doc_id", lines.normalised(F.col("text")).alias("norm"))
    both = both.select("x", "y").join(own.select(F.col("doc_id").alias("x"), F.col("norm").alias("s")), "x").join(own.select(F.col("doc_id").alias("y"), F.col("norm").alias("t")), "y")
    alike = both.where(F.levenshtein("s", "t") <= lines._most(F.length("s"), F.length("t"))).select("x", "y").collect()
    monkeypatch.setattr(lines, "PAIRS", 2000, raising=False)
    group = {r["doc_id"]: r["group_id"] for r in lines.line_groups(df).collect()}
    assert len(alike) > 50 and all(group[x] == group[y] for x, y in alike)


def test_common_grams_join_no_lines(spark):
    draw = random.Random(11)
    stock = ["of the other", "and which were", "for some reason", "with all those", "from here until", "that would have"]
    rows = []
    for k in range(800):
        words = ["".join(draw.choices("abcdefghijklmnopqrstuvwxyz", k=9)) for _ in range(8)]
        for part in stock:
            words.insert(draw.randrange(len(words)), part)
        rows.append((k, " ".join(words)))
    df = spark.createDataFrame(rows, "doc_id long, text string")
    common = lines.common_grams(df)
    assert any(common)
    rows = []
    for fitted in (None, common):
        seen = lines.sketches(lines.split_lines(df), False, fitted)
        keyed = lines._keyed(seen.select("h", "n", *lines.FAMILIES))
        rows.append(keyed.groupBy("key").agg(F.countDistinct("h").alias("lines")).where("lines > 1").agg(F.sum(F.col("lines") * F.col("lines"))).first()[0] or 0)
    assert 20 * rows[1] < rows[0]
    assert lines.line_groups(df).select("group_id").distinct().count() == 800


def test_bands_and_parts_lose_no_key(spark):
    lengths = spark.range(1, 1200).select(F.col("id").cast("int").alias("a"))
    pairs = lengths.crossJoin(lengths.withColumnRenamed("a", "b")).where((F.col("a") <= F.col("b")) & (F.col("b") - F.col("a") <= lines._most(F.col("a"), F.col("b"))))
    assert pairs.where(~F.arrays_overlap(lines.bands(F.col("a")), lines.bands(F.col("b")))).count() == 0
    keyed = spark.range(3000).select(F.xxhash64(F.col("id") % 1000).alias("key"), F.col("id").alias("h"))
    one, four = ({tuple(r) for r in lines._shared(keyed, parts).collect()} for parts in (1, 4))
    assert one == four and len(one) == 3000


def test_slips_in_many_near_copies(spark):
    """A line that very many documents have, each with slips of its own at other places, is one group."""
    draw = random.Random(17)
    letters = "abcdefghijklmnopqrstuvwxyz"
    base = " ".join("".join(draw.choices(letters, k=draw.randint(4, 8))) for _ in range(70))
    copies = []
    for _ in range(40):
        copy = list(base)
        for at in draw.sample([i for i, c in enumerate(base) if c != " "], len(base) // 22):
            copy[at] = draw.choice(letters)
        copies.append("".join(copy))
    others = [" ".join("".join(draw.choices(letters, k=draw.randint(4, 8))) for _ in range(70)) for _ in range(20)]
    df = spark.createDataFrame(list(enumerate(copies + others)), "doc_id long, text string")
    groups = {r["doc_id"]: r["group_id"] for r in lines.line_groups(df).collect()}
    assert all(edits(a, b) <= max(len(a), len(b)) // 10 for a, b in itertools.combinations(copies[:12], 2))
    assert len({groups[k] for k in range(40)}) == 1 and len(set(groups.values())) == 21
