import random
import re

from partialsky.llm import near_dedup as nd
from partialsky.llm.components import connected_components

WORD = re.compile(r"[^\x20\x09-\x0D]+")


def lower(t):
    return re.sub("[A-Z]", lambda m: m[0].lower(), t or "")


def shingle_set(text, k):
    w = WORD.findall(lower(text))
    return {tuple(w)} if 0 < len(w) < k else {tuple(w[i : i + k]) for i in range(len(w) - k + 1)}


def brute(rows, k, threshold=80):
    """Exact groups by comparing every pair that shares a shingle."""
    sets = {}
    for i, t in rows:
        sets[i] = shingle_set(t, k)
    parent = {i: i for i in sets}

    def root(x):
        while parent[x] != x:
            x = parent[x]
        return x

    ids = sorted(sets, key=lambda i: len(sets[i]))
    for p, i in enumerate(ids):
        for j in ids[p + 1 :]:
            a, b = sets[i], sets[j]
            if not a or 100 * len(a) < threshold * len(b):
                if a:
                    break
                continue
            n = len(a & b)
            if 100 * n >= threshold * (len(a) + len(b) - n):
                x, y = sorted((root(i), root(j)))
                parent[y] = x
    return {i: (len(sets[i]), root(i)) for i in sets}


def check(df, rows, k):
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in nd.near_duplicates(df, words=k).collect()}
    want = brute(rows, k)
    assert got == want, [(i, got[i], want[i]) for i in want if got[i] != want[i]][:5]


def test_small_cases(spark):
    long = " ".join(f"w{i}" for i in range(60))
    rows = [(0, None), (1, ""), (2, " \n"), (3, "one"), (4, "ONE"), (5, "two"), (6, "a b"), (7, "A\tb"), (8, "b a"), (9, long), (10, long + " tail"), (11, long.replace("w30", "x")), (12, "a b c d e f g h i j"), (13, "a b c d e f g h i k"), (14, "z " * 50), (15, "z z"), (16, "é" * 3), (17, "É" * 3)]
    df = spark.createDataFrame([(i, t, 1) for i, t in rows], "doc_id long, text string, node int")
    for k in (1, 2, 5):
        check(df, rows, k)


def test_repeated_and_null_ids(spark):
    df = spark.createDataFrame([(7, "a b c d"), (7, "a b c d"), (None, "a b c d"), (9, "a b c d"), (None, "q r s t"), (3, "")], "doc_id long, text string")
    got = sorted(((r.doc_id, r.component_id, r.kept) for r in nd.near_duplicates(df, words=2).collect()), key=repr)
    assert got == sorted([(7, 7, True), (7, 7, True), (None, 7, False), (9, 7, False), (None, None, True), (3, 3, True)], key=repr)


def test_empty_table(spark):
    assert nd.near_duplicates(spark.createDataFrame([], "doc_id long, text string")).count() == 0


def test_large_group_of_near_copies(spark):
    rng = random.Random(5)
    base = [f"w{rng.randrange(400)}" for _ in range(300)]
    rows = []
    for i in range(700):
        t = list(base)
        for _ in range(rng.randrange(0, 12)):
            t[rng.randrange(300)] = f"v{rng.randrange(9999)}"
        rows.append((i, " ".join(t)))
    rows += [(700 + i, " ".join(f"u{rng.randrange(5000)}" for _ in range(80))) for i in range(200)]
    check(spark.createDataFrame(rows, "doc_id long, text string"), rows, 2)


def test_documents_match_exact_groups(spark):
    df = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    rows = [(r.doc_id, r.text) for r in df.select("doc_id", "text").collect()]
    check(df, rows, 2)


def families(pairs, members, seed):
    """Families of near copies in pairs whose bases are linked across at about 0.82."""
    rng = random.Random(seed)
    rows = []
    for k in range(pairs):
        left = [f"p{k}w{i}" for i in range(400)]
        right = left[:360] + [f"q{k}w{i}" for i in range(40)]
        for base in (left, right):
            for _ in range(members):
                t = list(base)
                t[rng.randrange(400)] = f"z{rng.randrange(10**6)}"
                rows.append((len(rows), " ".join(t)))
    return rows


def test_families_linked_across(spark):
    """The members of a family agree most with each other; the links to the other family count all the same."""
    rows = families(12, 12, 3)
    check(spark.createDataFrame(rows, "doc_id long, text string"), rows, 1)


def test_crowded_region(spark, monkeypatch):
    """Partners are found however many rows tie with them, also where a region is dealt in blocks."""
    monkeypatch.setattr(nd, "CHUNK", 40, raising=False)
    rng = random.Random(8)
    base = [f"w{i}" for i in range(200)]
    rows = []
    for i in range(450):  # variants that mostly share 0.65 to 0.75 with each other
        t = list(base)
        for k in rng.sample(range(200), 30):
            t[k] = f"v{rng.randrange(10**6)}"
        rows.append((i, " ".join(t)))
        if i % 3 == 0:  # one partner of 0.8 and more
            for k in rng.sample(range(200), 20):
                t[k] = f"y{rng.randrange(10**6)}"
            rows.append((1000 + i, " ".join(t)))
    rng.shuffle(rows)
    check(spark.createDataFrame(rows, "doc_id long, text string"), rows, 1)


def test_components(spark):
    rng = random.Random(1)
    edges = [(i, i + 1) for i in range(100, 160)] + [(500, i) for i in range(501, 700)] + [(9, 9), (3, 2), (2, 3), (None, 4)] + [(rng.randrange(1000, 1400), rng.randrange(1000, 1400)) for _ in range(180)]
    parent = {}

    def root(x):
        parent.setdefault(x, x)
        while parent[x] != x:
            x = parent[x]
        return x

    for a, b in edges:
        if a is not None and a != b:
            x, y = sorted((root(a), root(b)))
            parent[y] = x
    got = {r.node: r.component for r in connected_components(spark.createDataFrame(edges, "a long, b long")).collect()}
    assert got == {x: root(x) for x in parent}
