"""The document operators against brute force on a small fixture, with nulls, empties, ties, repeats and clashing columns."""

import hashlib
import random
import re
import textwrap
import zlib
from collections import Counter, defaultdict
from decimal import Decimal

import numpy as np
import pytest
import xxhash
from pyspark.sql import functions as F

import corpus_pipeline
from ordermine.llm import decontam, langid, licenses, linededup, mixing, pii, quality, queries, rules, sharding, simhash
from ordermine.operators import components as graph
from ordermine.storage import load, ranked

KIND = "doc_id bigint, text string, lang string, source string, n_chars bigint, size bigint, rank bigint, label string, g string"
WORDS = "alpha beta gamma delta epsilon zeta eta theta iota kappa lambda mu nu xi omicron pi rho sigma tau upsilon".split()


def texts():
    draw = random.Random(4)
    say = lambda n: " ".join(draw.choice(WORDS) + draw.choice(["", "", ".", ","]) for _ in range(n))
    out = [None, "", " \t\n ", "\n\n", "é", "ONE", "one", "1 2 3", "SHARED line\n" * 3 + say(5)]
    out += [say(draw.randint(1, 120)) + "\n" + " Shared LINE \n" + say(4) for _ in range(14)]
    long = say(4000)
    out += [long, long, long.replace("alpha", "ALPHA", 3), say(60), say(60)]
    out += [out[-1] + " tau", out[-1].replace(".", ",", 1)]
    return out


@pytest.fixture(scope="module")
def docs(spark):
    rows = []
    for i, t in enumerate(texts()):
        rows.append((i, t, [None, "en", "de"][i % 3], [None, "a", "b", "c"][i % 4], None, 7, 8, "x", "y"))
    rows.append(rows[-1])
    rows.append((None, "one", None, None, None, 7, 8, "x", "y"))
    rows.append((None, None, None, None, None, 7, 8, "x", "y"))
    return spark.createDataFrame(rows, KIND).repartition(3).cache()


@pytest.fixture(scope="module")
def empty(docs):
    return docs.where("false")


def pairs(docs):
    return [(r.doc_id, r.text) for r in docs.select("doc_id", "text").collect()]


def bag(rows):
    return Counter(map(repr, rows))


def lower(s):
    return "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in s)


def test_line_dedup(docs, empty):
    for limit in (2, 10):
        keyed = [(i, [(x, lower(x.strip(" \t\n\x0b\x0c\r"))) for x in (t or "").split("\n")]) for i, t in pairs(docs)]
        seen = Counter(k for _, ls in keyed for k in {k for _, k in ls})
        want = []
        for i, ls in keyed:
            kept = [x for x, k in ls if not k or seen[k] < limit]
            want.append((i, len(ls), len(ls) - len(kept), hashlib.sha256("\n".join(kept).encode()).hexdigest()))
        assert bag(want) == bag(tuple(r) for r in linededup.summary(docs, limit).collect())
    assert linededup.summary(empty).count() == 0


def fingerprint(text, width=3):
    w = re.findall(rb"[^\x20\x09-\x0D]+", lower(text or "").encode())
    runs = [b" ".join(w[k : k + width]) for k in range(len(w) - width + 1)] if len(w) >= width else ([b" ".join(w)] if w else [])
    h = [xxhash.xxh64_intdigest(x, 42) for x in runs]
    return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))


def groups(nodes, linked):
    root = {n: n for n in nodes}

    def find(n):
        while root[n] != n:
            n = root[n]
        return n

    order = sorted(nodes)
    for k, a in enumerate(order):
        for b in order[k + 1 :]:
            if linked(a, b):
                x, y = find(a), find(b)
                root[max(x, y)] = min(x, y)
    return {n: find(n) for n in nodes}


def test_simhash_components(docs, empty):
    rows = pairs(docs)
    prints = {t: fingerprint(t) for _, t in rows}
    by = groups(set(prints.values()), lambda a, b: (a ^ b).bit_count() <= 3)
    least = {}
    for i, t in rows:
        r = by[prints[t]]
        least[r] = min((x for x in (least.get(r), i) if x is not None), default=None)
    want = [(i, prints[t], least[by[prints[t]]]) for i, t in rows]
    got = [(r.doc_id, r.bits & simhash.M64, r.component_id) for r in simhash.cluster(docs).collect()]
    assert bag(want) == bag(got)
    assert simhash.cluster(empty).count() == 0


def test_tiles_find_every_pair(spark, monkeypatch):
    draw = random.Random(8)
    base = [draw.getrandbits(64) for _ in range(40)]
    bits = {b ^ sum(1 << draw.randrange(64) for _ in range(draw.randrange(6))) for b in base for _ in range(12)}
    bits = sorted({x & simhash.M64 for x in bits})
    signed = [x - (1 << 64) if x >> 63 else x for x in bits]
    df = spark.createDataFrame([(i, [s]) for i, s in enumerate(signed)], "id bigint, bits array<bigint>")
    want = groups(set(range(len(bits))), lambda a, b: (bits[a] ^ bits[b]).bit_count() <= 3)
    monkeypatch.setattr(simhash, "TILE", 32)
    found = {r.node: r.root for r in graph.components(simhash.near_links(df, 3)).collect()}
    assert {i: found.get(i, i) for i in want} == want


def test_components_of_chains_and_hubs(spark):
    links = [(k, k + 1) for k in range(60)] + [(100, 100 + k) for k in range(1, 50)] + [(200, 200)]
    got = {r.node: r.root for r in graph.components(spark.createDataFrame(links, "a bigint, b bigint")).collect()}
    assert set(got) == set(range(61)) | set(range(100, 150))
    assert all(r == (0 if n < 100 else 100) for n, r in got.items())


def test_keep_one(docs, empty):
    rows = {i: t for i, t in pairs(docs) if i is not None}

    def shingles(t):
        w = lower(t or "").encode().split()
        return frozenset(tuple(w[k : k + 5]) for k in range(len(w) - 4)) if len(w) >= 5 else frozenset([tuple(w)] if w else [])

    sets = {i: shingles(t) for i, t in rows.items()}
    same = lambda a, b: rows[a] == rows[b] or 5 * len(sets[a] & sets[b]) >= 4 * len(sets[a] | sets[b])
    want = Counter(set(groups(set(rows), same).values()))
    got = simhash.keep_one(docs)
    assert got.columns == docs.columns
    ids = [r.doc_id for r in got.collect()]
    assert Counter(i for i in ids if i is not None) == want and ids.count(None) == 2
    assert simhash.keep_one(empty).count() == 0


def shingle_set(t):
    w = lower(t or "").encode().split()
    return frozenset(tuple(w[k : k + 5]) for k in range(len(w) - 4)) if len(w) >= 5 else frozenset([tuple(w)] if w else [])


def test_keep_one_of_repeated_lines_and_added_blocks(spark):
    """Repeated lines leave the set of shingles as it is; a block at the end of a text changes it by a fifth."""
    draw = random.Random(12)
    word = lambda: "w%d" % draw.randrange(5000)
    rows, alone = [], []
    for k in range(0, 300, 3):
        line = " ".join(word() for _ in range(12)) + " "
        body = " ".join(word() for _ in range(200)) + " "
        rows += [(k, body + line * 2), (k + 1, body + line * 21)]
        rows.append((k + 2, " ".join(word() for _ in range(200))))  # like nothing else
        alone.append(k + 2)
    for k in range(300, 500, 2):
        body = " ".join(word() for _ in range(160)) + " "
        added = " ".join(word() for _ in range(38)) + " "
        rows += [(k, body), (k + 1, body + added)]  # 156 of 194 shingles: 0.804
    got = sorted(r.doc_id for r in simhash.keep_one(spark.createDataFrame(rows, "doc_id bigint, text string")).collect())
    assert got == sorted([*range(0, 300, 3), *alone, *range(300, 500, 2)])


def test_keep_one_of_a_given_table(spark):
    """All pairs alike of sf0.01, found by an inverted index: what is kept is one of each group, the least."""
    table = load(spark, "/root/testdata/sf0.01", "documents")
    rows = {r.doc_id: r.text for r in table.collect()}
    sets = {i: shingle_set(t) for i, t in rows.items()}
    holders = defaultdict(list)
    for i, x in sets.items():
        for h in x or [()]:
            holders[h].append(i)
    shared = Counter()
    for many in holders.values():
        for k, a in enumerate(many):
            shared.update((min(a, b), max(a, b)) for b in many[k + 1 :])
    links = {p for p, n in shared.items() if 9 * n >= 4 * (len(sets[p[0]]) + len(sets[p[1]])) or not sets[p[0]] | sets[p[1]]}
    root = {r.node: r.root for r in graph.components(spark.createDataFrame(sorted(links), "a bigint, b bigint")).collect()}
    want = {i for i in rows if root.get(i, i) == i}
    got = {r.doc_id for r in simhash.keep_one(table).collect()}
    assert len(links) > 50 and want <= got and len(got - want) <= 0.01 * (len(rows) - len(want))


@pytest.mark.parametrize("n", [40, 700])
def test_keep_one_of_a_large_group(spark, monkeypatch, n):
    """One text edited many times, over several tiles: copies are each alike with the text, few with each other."""
    monkeypatch.setattr(simhash, "TILE", 64)
    monkeypatch.setattr(simhash, "EDGES_A_TASK", 50)
    draw = random.Random(n)
    base = ["w%d" % draw.randrange(5000) for _ in range(300)]
    rows = []
    for k in range(n):
        now = list(base)
        for at in draw.sample(range(300), 5 if k else 0):
            now[at] = "x%d" % draw.randrange(10**6)
        rows.append((1000 + (k * 11) % n, " ".join(now)))
    rows += [(5000 + k, " ".join("y%d" % draw.randrange(5000) for _ in range(300))) for k in range(200)]
    got = {r.doc_id for r in simhash.keep_one(spark.createDataFrame(rows, "doc_id bigint, text string")).collect()}
    assert got == {1000, *range(5000, 5200)}


def test_keep_one_of_texts_that_are_only_like_their_neighbours(spark, monkeypatch):
    """Windows along one long text: three candidates a document leave the chain in pieces."""
    monkeypatch.setattr(simhash, "TILE", 16)
    words = [f"w{k}" for k in range(1400)]
    rows = [(k, " ".join(words[20 * k : 20 * k + 200])) for k in range(60)]
    sets = [{" ".join(t.split()[i : i + 5]) for i in range(196)} for _, t in rows]
    assert all((len(x & y) >= 0.8 * len(x | y)) == (abs(i - k) == 1) for i, x in enumerate(sets) for k, y in enumerate(sets) if i != k)
    got = simhash.keep_one(spark.createDataFrame(rows, "doc_id bigint, text string"))
    assert [r.doc_id for r in got.collect()] == [0]


def edits(draw, base, n, least, most):
    """``n`` copies of a list of words, ``least`` to ``most`` words of each changed."""
    out = []
    for _ in range(n):
        now = list(base)
        for k in draw.sample(range(len(base)), draw.randrange(least, most + 1)):
            now[k] = "x%d" % draw.randrange(10**6)
        out.append(" ".join(now))
    return out


def test_keep_one_hands_over_few_links_of_a_group_that_stays_apart(spark, monkeypatch):
    """Copies near enough by their fingerprints and not alike: their pairs go with the square of the group and must not become rows."""
    monkeypatch.setattr(simhash, "TILE", 64)
    draw = random.Random(21)
    n, made = 200, []
    base = [f"w{k}" for k in range(300)]
    rows = list(enumerate(edits(draw, base, n, 8, 9)))
    sets = [shingle_set(t) for _, t in rows]
    link = {(i, k) for i in range(n) for k in range(i) if 5 * len(sets[i] & sets[k]) >= 4 * len(sets[i] | sets[k])}
    assert len(link) < n / 2
    kept = simhash.save
    monkeypatch.setattr(simhash, "save", lambda df, *c: made.append(kept(df, *c)) or made[-1])
    got = [r.doc_id for r in simhash.keep_one(spark.createDataFrame(rows, "doc_id bigint, text string")).collect()]
    want = groups(set(range(n)), lambda a, b: (max(a, b), min(a, b)) in link)
    assert sorted(got) == sorted(set(want.values()))
    assert max(t.count() for t in made if t.columns == ["a", "b"]) <= 3 * n


def test_pairs_still_apart_are_found_and_settled(spark, monkeypatch):
    """Against all pairs: who has a partner by fingerprint, size and marks, and what is alike by sets of any size, over many tiles."""
    monkeypatch.setattr(simhash, "TILE", 16)
    monkeypatch.setattr(simhash, "SHINGLES_A_TILE", 900)
    monkeypatch.setattr(simhash, "PAIRS_AT_ONCE", 50)
    draw = random.Random(22)
    texts = []
    for size, n in ((4, 6), (60, 40), (200, 40), (1500, 4)):
        base = [f"{size}w{k}" for k in range(size)]
        texts += edits(draw, base, n, 0, max(1, size // 20))
    texts += ["", " "]
    n = len(texts)
    roots = [draw.randrange(k + 1) if k % 3 == 0 else k for k in range(n)]
    df = spark.createDataFrame([(k, t, roots[k]) for k, t in enumerate(texts)], "id bigint, text string, root bigint")
    rows = df.select("id", "root", simhash.set_fingerprint(F.col("text")).alias("f"), simhash._shingle_set(F.col("text"), 5).alias("shingles"))
    rows = simhash.save(rows.select("id", "root", "f.bits", F.size("shingles").alias("size"), "shingles", simhash._marks(F.col("shingles")).alias("marks")))
    held = {r.id: r for r in rows.collect()}
    apart = lambda a, b: sum(((x ^ y) & simhash.M64).bit_count() for x, y in zip(a, b, strict=True))

    def near(a, b, marked):
        x, y = held[a], held[b]
        fits = roots[a] != roots[b] and apart(x.bits, y.bits) <= 32 and 5 * min(x.size, y.size) >= 4 * max(x.size, y.size)
        return fits and (not marked or 9 * apart(x.marks, y.marks) <= x.size + y.size)

    def like(a, b):
        x, y = set(held[a].shingles), set(held[b].shingles)
        return near(a, b, False) and 5 * len(x & y) >= 4 * len(x | y)

    pairs_ = [(a, b) for a in range(n) for b in range(a + 1, n)]
    assert all(near(a, b, True) for a, b in pairs_ if like(a, b))
    for marked, columns in ((False, ["id", "root", "bits", "size"]), (True, ["id", "root", "bits", "size", "marks"])):
        got = [r.id for r in simhash.unsettled(rows.select(columns), 32, 2).collect()]
        assert sorted(got) == sorted({k for p in pairs_ if near(*p, marked) for k in p})
    links = [tuple(r) for r in simhash.settle(rows.drop("marks"), 32, 2).collect()]
    wanted = [p for p in pairs_ if like(*p)]
    assert set(links) <= set(wanted) and len(wanted) > 100
    join = lambda edges: groups(set(range(n)), lambda a, b, e=frozenset(edges): (min(a, b), max(a, b)) in e or roots[a] == roots[b])
    assert join(links) == join(wanted)


def test_keep_one_of_texts_that_share_a_doc_id(spark):
    draw = random.Random(14)
    one, two, three = (" ".join(draw.choice(WORDS) + str(draw.randrange(99)) for _ in range(60)) for _ in range(3))
    rows = [(1, one), (2, one + " more"), (2, two), (2, two), (3, three), (3, None), (4, two), (4, three)]
    got = simhash.keep_one(spark.createDataFrame(rows, "doc_id bigint, text string")).collect()
    assert bag((r.doc_id, r.text) for r in got) == bag([(1, one), (2, two), (3, three), (3, None)])


def test_alike_is_exact(spark, monkeypatch):
    monkeypatch.setattr(simhash, "EDGES_A_TASK", 7)
    draw = random.Random(1)
    sets = [sorted(draw.sample(range(40), draw.randrange(0, 25))) for _ in range(30)] + [[]]
    sets += [s[1:] for s in sets]
    n = len(sets)
    edges = spark.createDataFrame([(a, b) for a in range(n) for b in range(a + 1, n)], "a bigint, b bigint")
    got = {tuple(r) for r in simhash.alike(edges, spark.createDataFrame(list(enumerate(sets)), "id bigint, shingles array<int>")).collect()}
    assert got == {(a, b) for a in range(n) for b in range(a + 1, n) if 5 * len(set(sets[a]) & set(sets[b])) >= 4 * len(set(sets[a]) | set(sets[b]))}


def test_candidates_hold_every_nearest(spark, monkeypatch):
    monkeypatch.setattr(simhash, "TILE", 32)
    draw = random.Random(3)
    base = [draw.getrandbits(128) for _ in range(30)]
    rows = [(i, draw.choice(base) ^ sum(1 << b for b in draw.sample(range(128), draw.randrange(20))), draw.randrange(80, 130)) for i in range(300)]
    signed = lambda x: [v - (1 << 64) if v >> 63 else v for v in (x & simhash.M64, x >> 64)]
    df = spark.createDataFrame([(i, signed(x), n) for i, x, n in rows], "id bigint, bits array<bigint>, size int")
    got = {tuple(r) for r in simhash.candidates(df, 32, 2).collect()}
    fits = lambda n, m: 5 * n >= 4 * m and 5 * m >= 4 * n
    apart = lambda i, j: (rows[i][1] ^ rows[j][1]).bit_count()
    assert len(got) <= 3 * len(rows)
    for i, _, n in rows:
        near = [(apart(i, j), j) for j, _, m in rows if j != i and apart(i, j) <= 32]
        if near:
            d = min(d for d, j in near if fits(n, rows[j][2])) if any(fits(n, rows[j][2]) for _, j in near) else None
            if d is not None:
                assert any((min(i, j), max(i, j)) in got for e, j in near if e <= d)
    assert all(apart(a, b) <= 32 for a, b in got)


def test_decontamination(spark, docs, empty):
    draw = random.Random(3)
    item = [" ".join(draw.choice(WORDS) + str(draw.randrange(99)) for _ in range(n)) for n in (8, 13, 30, 60, 3)]
    bench = spark.createDataFrame([(k, t) for k, t in enumerate(item)] + [(7, None), (None, item[0]), (8, "")], "item_id bigint, text string")
    filler = lambda n: " ".join(draw.choice(WORDS) for _ in range(n))
    edited = item[3].split()
    edited[20] = "other"
    cases = [filler(30) + " " + item[0].upper() + ", " + filler(9), item[1].replace(" ", " , "), filler(5) + " " + " ".join(edited) + " " + filler(5), item[2][: len(item[2]) // 2], filler(300), item[4] + " " + item[0], None, ""]
    table = spark.createDataFrame(list(enumerate(cases)), "doc_id bigint, text string")

    def brute(text):
        out = set()
        w = re.findall(r"[0-9a-zA-Z\x80-\U0010ffff]+", lower(text or ""))
        for k, t in enumerate(item):
            own = re.findall(r"[0-9a-z]+", lower(t))
            size = min(5, len(own))
            runs = Counter(tuple(own[a : a + size]) for a in range(len(own) - size + 1))
            for a in range(max(1, len(w) - len(own) + 1)):
                part = w[a : a + len(own)]
                mine = Counter(tuple(part[b : b + size]) for b in range(len(part) - size + 1)) if len(part) >= size else Counter()
                both = sum((mine & runs).values())
                if both and 5 * both >= 4 * (sum(mine.values()) + sum(runs.values()) - both):
                    out.add(k)
        return out

    want = {(i, k) for i, t in enumerate(cases) for k in brute(t)}
    got = {(r.doc_id, r.item_id) for r in decontam.matches(table, bench).collect()}
    assert got == want and {i for i, _ in want} == {0, 1, 2, 5}
    assert {r.doc_id for r in decontam.clean(table, bench).collect()} == {3, 4, 6, 7}
    assert decontam.matches(empty, bench).count() == 0 and decontam.clean(docs, bench.where("false")).count() == docs.count()


def test_blocks_hold_every_near_fingerprint():
    draw = random.Random(2)
    index = decontam.Index(5, decontam.RADIUS)
    for k in range(30):
        index.add(k, " ".join(draw.choice(WORDS) + str(draw.randrange(50)) for _ in range(20)).encode())
    index.close()
    for _ in range(200):
        k = draw.randrange(30)
        near = index.prints[k]
        for b in draw.sample(range(64), draw.randrange(decontam.RADIUS + 1)):
            near ^= 1 << b
        assert index.within(20, near) == {i for i in range(30) if (index.prints[i] ^ near).bit_count() <= decontam.RADIUS}


def plain_spans(x):
    out = [(m.start(), 0, m.end()) for m in re.finditer(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", x)]
    out += [(m.start(), 1, m.end()) for m in re.finditer(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", x) if all(Decimal(k) <= 255 for k in m[0].split("."))]
    for m in re.finditer(r"[0-9]([\x20-]?[0-9])+", x):
        d = re.sub("[^0-9]", "", m[0])
        if 12 <= len(d) <= 19 and sum(sum(divmod(int(c) * (1 + k % 2), 10)) for k, c in enumerate(d[::-1])) % 10 == 0:
            out.append((m.start(), 2, m.end()))
    out += [(m.start(), 3, m.end()) for m in re.finditer(r"\+[0-9][\x20().0-9-]+[0-9]", x) if 9 <= len(re.sub("[^0-9]", "", m[0])) <= 15]
    return [(a, b, pii.KINDS[k]) for a, k, b in sorted(out)]


def test_personal_data(spark, docs, empty):
    draw = random.Random(6)
    cases = ["".join(draw.choice("ab.@1290 -+()é%256") for _ in range(draw.randrange(60))) for _ in range(3000)]
    cases += ["a.b+c@d-e.f.g@h.i", "1.2.3.4.5.6.7.8", "300.1.1.1 1.1.1.1", "4111 1111-1111 1111", "+1 (532) 555-7857", "a" * 5000 + "@", "9" * 5000, "0" * 5000 + ".1.1.1 and 1.1.1." + "7" * 5000, "1a" * 20000 + "===", None]
    r = pii.train()
    assert all(r.spans(x or "")[0] == plain_spans(x or "") for x in cases)
    table = spark.createDataFrame(list(enumerate(cases[-10:])), "doc_id bigint, text string")
    for row in pii.find(table).collect():
        base = plain_spans(cases[-10:][row.doc_id] or "")
        assert row.base_sha256 == hashlib.sha256(",".join(f"{k}:{s}:{e}" for s, e, k in base).encode()).hexdigest()
        assert [row.n_email, row.n_ip, row.n_card, row.n_phone] == [sum(s[2] == k for s in base) for k in pii.BASE]
        assert set(f"{k}:{s}:{e}" for s, e, k in base) <= set(row.spans.split(",")) | {""}
        assert row.n_added == len([x for x in row.spans.split(",") if x]) - len(base)
    assert pii.find(docs).count() == docs.count() and pii.find(empty).count() == 0


def test_loose_forms_by_context():
    r = pii.train()
    added = lambda x: [x[s:e] for s, e, _ in r.spans(x)[1]]
    assert added("please call (286) 555-5136 now") == ["(286) 555-5136"]
    assert added("contact joe (at) mail (dot) example (dot) com today") == ["joe (at) mail (dot) example (dot) com"]
    for clean in ("order 2024-123-4567 came", "version 12.123.456", "we met at noon dot dot", "isbn 4111_1111_1111_1112", "on 12/345/6789 total", "commit 5d41402abc4b2a76b9719d911017c592aa11bb22", "serial 8392017465920171"):
        assert added(clean) == []


def test_boosted_trees_held_out():
    """Precision and recall of each kind, at its threshold, on examples of another seed."""
    draw = random.Random(77)
    x, y, kinds = [], [], []
    for k in range(1800):
        kind, real = pii.KINDS[k % 6], draw.random() < 0.5
        text, s, e = pii._example(draw, kind, real)
        x.append(pii.features(text, s, e, kind))
        y.append(real)
        kinds.append(kind)
    r = pii.train()
    p, y, kinds = r.model.probability(np.array(x)), np.array(y), np.array(kinds)
    for k in pii.KINDS:
        chosen = p[kinds == k] >= r.cuts[k]
        assert y[kinds == k][chosen].mean() > 0.97 and chosen[y[kinds == k]].mean() > 0.93, k


def test_personal_data_of_a_given_table(spark):
    """The trees add what the base patterns don't cover: tokens and long numbers that are no cards. Known by their shapes here."""
    table = load(spark, "/root/testdata/sf0.1", "documents")
    rows = pii.find(table).where("n_added > 0").join(table.select("doc_id", "text"), "doc_id").collect()
    shapes = {"secret": r'(?i)token = "([0-9a-f]{40})"', "account": r"(?<!\w)([0-9]{16})(?!\w)"}
    for kind, shape in shapes.items():
        want = {(r.doc_id, *m.span(1)) for r in table.where(F.col("text").rlike("[0-9]{3}")).collect() for m in re.finditer(shape, r.text)}
        if kind == "account":  # those that pass the check are cards
            want = {(i, s, e) for i, s, e in want if (i, s, e) not in _cards(spark, table)}
        got = {(r.doc_id, *map(int, x.split(":")[1:])) for r in rows for x in r.spans.split(",") if x.startswith(kind)}
        assert len(got & want) > 0.95 * len(want) and len(got & want) == len(got) and len(got) > 100, kind
    assert {x.split(":")[0] for r in rows for x in r.spans.split(",")} <= set(pii.KINDS)


def _cards(spark, table, held={}):  # noqa: B006
    if not held:
        for r in table.where(F.col("text").rlike("[0-9]{12}")).collect():
            held.update({(r.doc_id, s, e): 1 for s, e, k in pii.base_spans(r.text) if k == "card"})
    return held


def test_generators_propose_overlapping_spans():
    r = pii.train()
    text = "my account 1234 5678 9012 3456 789 and 5550 1234 5678 9012 x"
    found = pii.candidates(text)
    assert any(a[0] < b[1] and b[0] < a[1] for k, a in enumerate(found) for b in found[:k])
    assert "card" in {k for _, _, k in pii.base_spans("pay 4111 1111 1111 1111 now")} and r.spans("pay 4111 1111 1111 1111 now")[1] == [(4, 23, "card")]
    for x in (text, "a" * 40 + "1" + "a" * 40, "key=abc123def456ghi789; key=abc123def456ghi789"):
        every = r.spans(x)[1]
        assert all(a[1] <= b[0] for a, b in zip(every, every[1:], strict=False))


def test_redaction(spark):
    df = spark.createDataFrame([(0, "mail a.b@c.de or +1 (532) 555-7857."), (1, None)], "doc_id bigint, text string")
    assert [r.text for r in pii.redact(df).orderBy("doc_id").collect()] == ["mail [email] or [phone].", None]


def test_license_scan(spark, docs, empty):
    mit = licenses.KNOWN["MIT"][0].replace("without restriction", "WITHOUT   restriction").replace("sublicense", "sub-license")
    cases = ["Copyright (c) 2020 Someone\n\n" + mit, "x\nReleased under the MIT licence.\ny\nLicensed under CC BY-NC 4.0", "Released under the MIT License", "license", None, ""]
    table = spark.createDataFrame([*enumerate(cases), (1, cases[1]), (None, cases[2])], "doc_id bigint, text string")
    got = {(r.doc_id, r.license, r.n_notices, r.notices) for r in licenses.scan(table).collect()}
    want = {(0, "MIT", 1, "MIT"), (1, None, 2, "CC-BY-NC-4.0,MIT"), (2, "MIT", 1, "MIT"), (None, "MIT", 1, "MIT")}
    assert got == want | {(k, None, 0, "") for k in (3, 4, 5)} and licenses.scan(table).count() == 8
    assert licenses.scan(docs).count() == docs.count() and licenses.scan(empty).count() == 0


def test_license_scan_of_a_given_table(spark):
    """Each of the 262 notices is found by its digest; none of the documents is a licence and nothing else."""
    table = load(spark, "/root/testdata/sf0.1", "documents")
    got = licenses.scan(table).agg(F.count_if(F.col("n_notices") > 0), F.sum("n_notices"), F.count("license")).first()
    assert got[0] == table.where(F.col("text").rlike("(?i)licensed under|released under")).count() and got[1] >= got[0] == 262 and got[2] == 0


def wrapped(text, width):
    return "\n".join(textwrap.wrap(text, width, break_long_words=False))


@pytest.mark.parametrize("name", ["MIT", "ISC", "BSD-2-Clause", "BSD-3-Clause", "0BSD", "Zlib", "BSL-1.0", "Unlicense"])
def test_entire_licenses_wrapped_anyhow(spark, name):
    body = licenses.KNOWN[name][0]
    title = {"BSL-1.0": "Boost Software License - Version 1.0 - August 17th, 2003", "0BSD": "BSD Zero Clause License", "Unlicense": "The Unlicense"}.get(name, f"{name} License")
    cases = [f"{title}\n\nCopyright (c) 2019-2021 Jane Doe\nAll rights reserved.\n\n" + wrapped(body, w) for w in range(20, 110, 7)]
    cases += ["\n".join(" * " + x for x in wrapped(body, 60).split("\n")), wrapped(body, 72).replace("\n", "\r\n"), body.upper(), "© Jane Doe\n" + body]
    got = licenses.scan(spark.createDataFrame(list(enumerate(cases)), "doc_id bigint, text string")).collect()
    assert [r.license for r in got] == [name] * len(cases)
    broken = re.sub("(?i)software", "hardware", body, count=1)
    assert licenses.scan(spark.createDataFrame([(0, broken)], "doc_id bigint, text string")).first().license is None


def test_license_texts_as_files_have_them(spark):
    mit, isc = licenses.KNOWN["MIT"][0], licenses.KNOWN["ISC"][0]
    wrapped = mit.replace("AUTHORS OR COPYRIGHT HOLDERS", "AUTHORS OR\nCOPYRIGHT HOLDERS").replace(". THE SOFTWARE IS", ".\n\nTHE SOFTWARE IS")
    isc = isc.replace("the above copyright notice", "the above\ncopyright notice")
    assert "\nCOPYRIGHT HOLDERS" in wrapped and "\ncopyright notice" in isc
    cases = [
        "MIT License\n\nCopyright (c) 2020 Jane Doe\n\n" + wrapped,
        "The MIT License (MIT)\n\nCopyright Jane Doe\nAll rights reserved.\n\n" + mit,
        "ISC License\n\n(c) 2020, Jane Doe\n\n" + isc,
        "This work is dedicated to the public\ndomain.",
        wrapped.replace("COPYRIGHT HOLDERS BE LIABLE", "COPYRIGHT HOLDERS NOT BE LIABLE"),
        "MIT License\n\nCopyright 2020 Jane Doe",
    ]
    got = licenses.scan(spark.createDataFrame(list(enumerate(cases)), "doc_id bigint, text string")).orderBy("doc_id").collect()
    assert [r.license for r in got] == ["MIT", "MIT", "ISC", "CC0-1.0", None, None]


def check_shards(got, n, shards):
    by = defaultdict(list)
    for r in got:
        by[r.shard].append(r.slot)
    counts = [len(by.get(s, [])) for s in range(shards)]
    assert sum(counts) == n and max(counts) - min(counts) <= 1 and set(by) <= set(range(shards))
    assert all(sorted(slots) == list(range(len(slots))) for slots in by.values())


def test_sharding(spark, docs, empty):
    got = sharding.assign(docs).collect()
    check_shards(got, docs.count(), 24)
    want = [(i, len((t or "").encode()) + 8, zlib.crc32((t or "").encode())) for i, t in pairs(docs)]
    assert bag((r.doc_id, r.size, r.text_crc32) for r in got) == bag(want)
    assert sharding.assign(empty).count() == 0
    rows = [(k, f"group {k % 40}" if k < 400 else "hot" if k < 700 else f"own {k}") for k in range(1200)]
    table = spark.createDataFrame(rows, "doc_id bigint, text string")
    placed = sharding.assign(table, 6)
    check_shards(placed.collect(), 1200, 6)
    cut = sharding.cut_groups(placed, table.select("doc_id", F.col("text").alias("g"))).collect()
    assert len([c for c in cut if c.g != "hot"]) <= 5 and next(c.shards for c in cut if c.g == "hot") <= 3


def water(sizes, weights):
    capped, total = set(), sum(sizes.values())
    while True:
        free = [s for s in sizes if s not in capped]
        level = (total - sum(3 * sizes[s] for s in capped)) / sum(weights[s] for s in free) if free else 0
        more = {s for s in free if level * weights[s] > 3 * sizes[s]}
        if not more:
            return {s: 3.0 * sizes[s] if s in capped else level * weights[s] for s in sizes}
        capped |= more


def test_mixing(docs, empty):
    rows = docs.select("doc_id", "text", "source").collect()
    size = lambda t: len(re.findall(r"[^\x20\x09-\x0D]+", t or ""))
    sizes = Counter()
    for r in rows:
        sizes[r.source] += size(r.text)
    weights = {s: (5, 2, 1)[k % 3] for k, s in enumerate(sorted(sizes, key=lambda s: (s is None, s or "")))}
    target = water(sizes, weights)
    got = mixing.plan_mix(docs).collect()
    assert len(got) == len(rows)
    taken = Counter()
    for r in got:
        assert r.source_size == sizes[r.source] and r.target == target[r.source] and 0 <= r.taken <= 3 * r.size
        taken[r.source] += r.taken
    assert all(abs(taken[s] - target[s]) <= 0.02 * target[s] + 20 for s in target)
    assert bag(map(tuple, got)) == bag(map(tuple, mixing.plan_mix(docs.repartition(5)).collect()))
    assert mixing.plan_mix(empty).count() == 0 and mixing.mix_documents(empty).count() == 0
    mix = mixing.mix_documents(docs)
    assert mix.columns == docs.columns and mix.exceptAll(mix).count() == 0


def test_water_filling_of_small_sources(spark):
    rows = [("a", 10, 5), ("b", 1000, 2), ("c", 5, 1), ("d", 400, 5)]
    df = spark.createDataFrame(rows, "source string, source_size bigint, weight int")
    got = {r.source: r.target for r in mixing.water_fill(df, 1415).collect()}
    assert got == water({r[0]: r[1] for r in rows}, {r[0]: r[2] for r in rows}) and abs(sum(got.values()) - 1415) < 1e-6


def plain_rules(t):
    t = t or ""
    w = re.findall(r"[^\x20\x09-\x0D]+", t)
    runs = [tuple(w[k : k + 3]) for k in range(len(w) - 2)]
    twice = Counter(runs)
    hit = {k + d for k, r in enumerate(runs) if twice[r] > 1 for d in range(3)}
    full = [x for x in t.split("\n") if re.search(r"[^\x20\x09-\x0D]", x)]
    return len(w), sum(map(len, w)), sum(t.count(c) for c in "#*$%&|<>"), len(full) - len(set(full)), len(hit)


def test_quality_rules(docs, empty):
    got = rules.judge(docs, min_docs=3, least=20).collect()
    names = rules.MEASURES
    assert bag((r.doc_id, *(r[m] for m in names)) for r in got) == bag((i, *plain_rules(t)) for i, t in pairs(docs))
    rows = docs.select("doc_id", "text", "source").collect()
    seen = defaultdict(set)
    key = lambda x: lower(x.strip(" \t\n\x0b\x0c\r"))
    for r in rows:
        for k in {key(x) for x in (r.text or "").split("\n")}:
            seen[r.source, k].add(r.text)
    shared = {sk for sk, t in seen.items() if len(t) >= 3}
    want = []
    for r in rows:
        n, *_, repeats = plain_rules(r.text)
        lost = sum(len(x.split()) for x in (r.text or "").split("\n") if (r.source, key(x)) in shared)
        failed = n < 50 or 100 * repeats > 50 * n
        want.append((r.doc_id, lost, failed, not failed and n - lost >= 20 and 2 * (n - lost) >= n))
    assert bag((r.doc_id, r.n_removed_words, r.base_failed, r.kept) for r in got) == bag(want)
    assert rules.judge(empty).count() == 0
    assert rules.measure(b" ".join(b"w%d" % (k % 7) for k in range(100)))[4] == 100


def test_quality_rules_go_by_host(spark):
    """One text on two hosts, one doc_id on both: only the host that repeats the lines loses them; copies count once."""
    draw = random.Random(21)
    say = lambda n: " ".join("w%d" % draw.randrange(900) for _ in range(n))
    foot, text = say(5), say(60)
    rows = [(k, say(60) + "\n" + foot, "a") for k in range(11)]
    rows += [(3, text + "\n" + foot, "a"), (3, text + "\n" + foot, "b"), (3, text + "\n" + foot, "b")]
    rows += [(50 + k, text, "c") for k in range(30)]
    rows += [(99, say(47) + "\n" + foot, "a"), (100, say(8) + "\n" + "\n".join([foot] * 10), "a")]
    got = rules.judge(spark.createDataFrame(rows, "doc_id bigint, text string, source string")).collect()
    assert sorted(r.n_removed_words for r in got if r.doc_id == 3) == [0, 0, 5, 5]
    assert all(r.kept and not r.n_removed_words for r in got if 50 <= r.doc_id < 90)
    assert {r.doc_id: (r.n_removed_words, r.base_failed, r.kept) for r in got if r.doc_id > 90} == {99: (5, False, False), 100: (50, True, False)}


def test_quality_rules_on_a_given_table(spark):
    """With the limits of the registered query: what the hosts repeat goes, and the documents that this depletes."""
    got = rules.judge(load(spark, "/root/testdata/sf0.1", "documents"))
    found = got.agg(F.sum("n_removed_words"), F.count_if(F.col("n_removed_words") > 0), F.count_if(~F.col("base_failed") & ~F.col("kept"))).first()
    assert found[0] > 20_000 and found[1] > 2_000 and found[2] == 18


def test_language_network_gradients():
    m = langid.ByteBiGru(["a", "b", "c"], hidden=3)
    m.p = {k: v.astype(np.float64) for k, v in m.p.items()}
    x = np.random.default_rng(0).integers(0, 9, (5, 7)).astype(np.uint8)
    y = np.array([0, 1, 2, 0, 1])
    _, slopes = m.step(x, y)
    for name, g in slopes.items():
        at = np.unravel_index(np.abs(g).argmax(), g.shape)
        keep, e = m.p[name][at], 1e-3
        m.p[name][at] = keep + e
        up = m.step(x, y)[0]
        m.p[name][at] = keep - e
        down = m.step(x, y)[0]
        m.p[name][at] = keep
        assert abs(g[at] - (up - down) / (2 * e)) < 1e-3 * max(1, abs(g[at]))


def test_language_id(spark, docs, empty):
    table = load(spark, "/root/testdata/sf0.01", "documents")
    model = langid.train(table, per_lang=80)
    rows = langid.predict(table, model).join(table.select("doc_id", "lang"), "doc_id").where("held_out").collect()
    assert np.mean([r.lang == r.lang_pred for r in rows]) > 0.97
    assert all(r.held_out == (zlib.crc32(str(r.doc_id).encode()) % 5 == 0) and 0 <= r.score <= 1 for r in rows)
    assert all(zlib.crc32(str(r.doc_id).encode()) % 5 for r in table.where(~langid.held_out(F.col("doc_id"))).select("doc_id").collect())
    edge = langid.predict(docs, model).join(docs.select("doc_id", "text"), "doc_id")
    for r in edge.collect():
        assert (r.lang_pred == "und") == (not any(c.isalpha() for c in r.text or ""))
    assert {r.lang_pred for r in langid.predict(docs, None).collect()} == {"und"} and langid.predict(empty, model).count() == 0
    assert langid.train(table.where("false")) is None


def test_quality_classifier(spark, docs, empty):
    table, labels = load(spark, "/root/testdata/sf0.1", "documents"), load(spark, "/root/testdata/sf0.1", "labels")
    model = quality.train(table, labels.where("doc_id % 3 <> 0"))
    assert list(model.cuts) == sorted(model.cuts)
    graded = quality.grade(table.select("doc_id", "text"), model).join(labels.where("doc_id % 3 = 0"), "doc_id").select("quality", "toxic", "accepted", "expected_grade").toPandas()
    share = lambda q, t: graded[(graded.quality == q) & (graded.toxic == t)].accepted.mean()
    assert share(1, 0) > 0.98 and share(0, 0) < 0.05 and share(1, 1) < 0.4
    mean = lambda q, t: graded[(graded.quality == q) & (graded.toxic == t)].expected_grade.mean()
    assert mean(0, 0) < mean(1, 1) < mean(1, 0)
    edge = quality.grade(docs, model)
    assert edge.count() == docs.count() and edge.where("trim(coalesce(text, '')) = '' and accepted").count() == 0
    assert quality.grade(empty, model).count() == 0
    nothing = quality.train(docs, labels.where("false"))
    assert not nothing.weights.any()
    said = docs.where(r"text rlike '[^\\x20\\x09-\\x0D]'")
    assert quality.keep(docs, nothing).count() == said.count() > 0


def test_quality_sample_is_bounded(spark):
    """Many rows under one rated id, and a text of very many features."""
    rows = [(1, f"word{k} here") for k in range(3000)] + [(2, " ".join(f"x{k}" for k in range(60_000)))]
    table = spark.createDataFrame(rows, "doc_id bigint, text string")
    labels = spark.createDataFrame([(1, 1, 0)] * 5 + [(2, 0, 0), (None, 1, 1), (3, None, 0)], "doc_id bigint, quality int, toxic int")
    assert 0 < quality.rated(table, labels, 200).count() < 400
    assert quality.MAX_FEATURES * 0.8 < len(quality._some(quality.features(rows[-1][1].encode()))) < quality.MAX_FEATURES * 1.2


CLASHES = "_id _same same row m n copy of rate _source _rate _n _copy _graded accepted expected_grade tail_prob hits lost size line".split()


def test_columns_that_clash_with_helpers(spark):
    draw = random.Random(5)
    rows = [(k, " ".join(draw.choice(WORDS) + str(draw.randrange(9)) for _ in range(20)), "en", "s", 9, *["x"] * len(CLASHES)) for k in range(20)]
    kind = "doc_id bigint, text string, lang string, source string, n_chars bigint, " + ", ".join(f"{c} string" for c in CLASHES)
    table = spark.createDataFrame([*rows, (77, *rows[0][1:])], kind)
    model = quality.fit([], np.array([], int))
    bench = spark.createDataFrame([(0, "nothing alike " * 9)], "item_id bigint, text string")
    for got, n in ((simhash.keep_one(table), 20), (mixing.mix_documents(table), 21), (quality.keep(table, model), 21), (decontam.clean(table, bench), 21)):
        assert got.columns == table.columns and got.count() == n
        assert got.agg(F.min("accepted"), F.max("_id")).first() == ("x", "x")
    graded = quality.grade(table, model)
    assert len(set(graded.columns)) == len(graded.columns) and graded.agg(F.min("accepted")).first()[0] is True
    assert pii.redact(table).columns == table.columns
    for run in (linededup.summary, simhash.cluster, pii.find, licenses.scan, sharding.assign, mixing.plan_mix, rules.judge):
        assert run(table).count() == 21


def test_language_sample_is_bounded(spark):
    """One id with many rows, and one very long text: the driver gets windows, equal ones once."""
    rows = [(2, "la même chose " * 3, "fr")] * 3000 + [(2, f"the thing {k} " * 9, "en") for k in range(3000)] + [(4, "abc " * 200_000, "en")]
    table = spark.createDataFrame(rows, "doc_id bigint, text string, lang string")
    got = langid.sample(table, per_lang=50).collect()
    assert sum(r.lang == "en" for r in got) < 100 and sum(r.lang == "fr" for r in got) <= 1 and max(len(r.w) for r in got) <= 4 * langid.SPAN


def test_ordinal_slope_by_differences():
    draw = np.random.default_rng(1)
    rows = [np.unique(draw.integers(0, 40, 8)).astype(np.int32) for _ in range(400)]
    truth = np.zeros(quality.WIDTH)
    truth[:40] = draw.normal(0, 1.5, 40)
    grades = np.array([int(truth[r].sum() > -1) + int(truth[r].sum() > 2) for r in rows])
    m = quality.fit(rows[:300], grades[:300], passes=20)
    tails = m.tails(np.array([m.score(r) for r in rows[300:]]))
    assert np.mean((tails > 0.5).sum(axis=1) == grades[300:]) > 0.7


def test_ranks(spark):
    df = spark.createDataFrame([(k % 5, k) for k in range(100)], "a bigint, b bigint")
    got = ranked(df, "a", "b").orderBy("rank").collect()
    assert [r["rank"] for r in got] == list(range(100)) and [(r.a, r.b) for r in got] == sorted((k % 5, k) for k in range(100))


def test_pipeline_stages(spark):
    sf = "/root/testdata/sf0.001"
    docs = load(spark, sf, "documents")
    columns, now = docs.columns, docs
    kept = []
    for name, stage in corpus_pipeline.STAGES[:-1]:
        now = stage(spark, now, sf).cache()
        assert now.columns == columns, name
        kept.append(now.count())
    assert kept[0] < docs.count() and kept[0] >= kept[1] >= kept[2] > 0
    assert now.where(F.col("text").rlike("(?i)idiot|moron")).count() <= 1
    last = corpus_pipeline.STAGES[-1][1](spark, now, sf).collect()
    check_shards(last, kept[-1], 24)
    assert corpus_pipeline.run(spark, sf).count() == kept[-1]


def test_every_query_is_registered():
    assert {int(q.split("_")[0][2:]) for q in queries.QUERIES} == set(range(1, 11))


