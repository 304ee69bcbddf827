import random
import re
import time

import pytest

from seqclean.llm import ngram_jaccard as nj


def brute(rows, n, num, den):
    sets = []
    for i, text in rows:
        w = re.findall(r"[^\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m[0].lower(), text or ""))
        k = min(n, len(w)) or 1
        sets.append((i, {tuple(w[j : j + k]) for j in range(len(w) - k + 1)} if w else set()))
    root = {i: i for i, _ in rows}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for x, (i, a) in enumerate(sets):
        for j, b in sets[:x]:
            if a and b and den * len(a & b) >= num * len(a | b):
                p, q = sorted((find(i), find(j)))
                root[q] = p
    return sorted((i, len(s), find(i)) for i, s in sets)


def corpus(seed, groups=6, copies=12, plain=60):
    r = random.Random(seed)
    word = lambda: "".join(r.choice("abcdeé") for _ in range(r.randint(2, 6)))
    rows, i = [(0, None), (1, ""), (2, " \n\t"), (3, "one"), (4, "One"), (5, "one two"), (6, "two one"), (7, "ONE\u000btwo")], 10
    line = " ".join(word() for _ in range(30))
    for _ in range(plain):
        rows.append((i, line + "\n" + " ".join(word() for _ in range(r.randint(1, 80)))))
        i += 1
    for g in range(groups):
        base = [word() for _ in range(r.randint(20, 200))]
        for _ in range(copies):
            w = base[:]
            for _ in range(r.randint(0, max(1, len(w) // 25))):
                w[r.randrange(len(w))] = word()
            rows.append((i, " ".join(w) if g else line))
            i += 1
    r.shuffle(rows)
    return rows


def classes(spark, rows, **kw):
    df = spark.createDataFrame([(i, t, "x", 1.0) for i, t in rows], "doc_id long, text string, h string, component_id double")
    return sorted(map(tuple, nj.ngram_jaccard_join(df, **kw).collect()))


@pytest.mark.parametrize("n,num,seed", [(3, 90, 1), (5, 80, 2)])
def test_equals_brute_force(spark, n, num, seed):
    rows = corpus(seed)
    assert classes(spark, rows, n=n, num=num, den=100) == brute(rows, n, num, 100)


@pytest.mark.parametrize("hot,places,seed", [(2, 500_000, 3), (10**9, 0, 4), (5, 0, 5)])
def test_dense_groups_hot_columns_and_pivots(spark, monkeypatch, hot, places, seed):
    """Small blocks and columns, so that groups have many blocks; hot columns apart or not; places broadcast or dealt."""
    for name, value in (("DENSE_COLUMN", 3), ("BLOCK", 4), ("SLICE", 16), ("HOT", hot), ("OFTEN", 1), ("BROADCAST_PLACES", places)):
        monkeypatch.setattr(nj, name, value)
    rows = corpus(seed, groups=3, copies=40)
    assert classes(spark, rows, n=3, num=90, den=100) == brute(rows, 3, 90, 100)


def test_pivots_link_a_group_of_near_copies_without_all_block_pairs(spark, monkeypatch):
    monkeypatch.setattr(nj, "BLOCK", 4)
    r = random.Random(2)
    base = [f"w{k}" for k in range(300)]
    rows = [(i, " ".join(base[:i] + [f"x{i}"] + base[i + 1 :])) for i in range(200)]
    shipped = []
    own = nj._outer_places
    monkeypatch.setattr(nj, "_outer_places", lambda member: shipped.append(member.count()) or own(member))
    assert {c for _, _, c in classes(spark, rows, n=3, num=90, den=100)} == {0} and shipped == []
    far = [(i + 1000, " ".join(base[:150] + [f"y{i}_{k}" for k in range(r.randint(140, 160))])) for i in range(30)]
    assert classes(spark, rows + far, n=3, num=90, den=100) == brute(rows + far, 3, 90, 100)


def test_texts_of_one_id_link_it(spark):
    a, b, c = (" ".join(f"{x}{k}" for k in range(20)) for x in "abc")
    rows = [(3, a), (4, b), (7, a), (7, b), (9, c), (7, c + " d"), (7, a), (11, "z")]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    got = sorted({(x["doc_id"], x["component_id"]) for x in nj.ngram_jaccard_join(df, 3, 90, 100).collect()})
    assert got == [(3, 3), (4, 3), (7, 3), (9, 3), (11, 11)] and nj.ngram_jaccard_join(df, 3, 90, 100).count() == 8


def test_order_counts_all_documents(spark, monkeypatch):
    monkeypatch.setattr(nj, "HOT", 50)
    df = spark.createDataFrame([(f"own{k} " + ("common words here" if k % 2 else "other two things"),) for k in range(120)], "text string").repartition(3)
    order = nj._order_hint(df, 3)
    common = nj.shingles("common words here", 3)
    assert common[0] in order.h and order.hot[list(order.h).index(common[0])] and len(order.h) == 2
    ordinary, hot = order.prefix(nj.shingles("a b common words here", 3), 90, 100)
    assert len(ordinary) + len(hot) == 3 and hot.tolist() == common.tolist()
    assert len(nj._order_hint(df.limit(0), 3).h) == 0


def test_edge_tables(spark):
    assert classes(spark, [], n=3, num=90, den=100) == []
    df = spark.createDataFrame([(None, "a b c"), (1, "a b c"), (1, "a b c"), (2, "x")], "doc_id long, text string")
    got = sorted(map(tuple, nj.ngram_jaccard_join(df, 3, 90, 100).collect()), key=str)
    assert got == sorted([(None, 1, None), (1, 1, 1), (1, 1, 1), (2, 1, 2)], key=str)


def test_long_text_in_pieces(monkeypatch):
    text = " ".join(f"w{i} É{i}" for i in range(3000))
    whole = nj.word_hashes(text)
    monkeypatch.setattr(nj, "_PIECE", 1000)
    assert (nj.word_hashes(text) == whole).all() and len(whole) == 6000
    assert (nj.word_hashes("AB cd") == nj.word_hashes("ab\x0bCD")).all()


def test_shingles_too_scattered_for_any_task_order_the_columns(spark, monkeypatch):
    """A shingle of many documents that no task meets twice is no rare one: it would join unlike documents in one group."""
    monkeypatch.setattr(nj, "DENSE_COLUMN", 10)
    monkeypatch.setattr(nj, "COUNTED", 8)
    texts = [" ".join(["common words here", *(f"t{k}x{j}" for j in range(24))]) for k in range(120)]
    df = spark.createDataFrame([(k, t) for k, t in enumerate(texts)], "doc_id long, text string").repartition(8)
    order = nj._order_hint(df, 3)
    common = nj.shingles("common words here", 3)
    rare, hot = order.prefix(nj.shingles(texts[0], 3), 90, 100)
    assert len(order.short) == 1 and common[0] not in rare and len(hot) == 0
    met = []
    monkeypatch.setattr(nj, "_group_links", lambda docs, groups, *rest: met.append(groups.count()) or groups.selectExpr("id AS a", "id AS b"))
    assert {d == c for d, _, c in nj.ngram_jaccard_join(df, 3, 90, 100).collect()} == {True} and met == [0]


def test_packed_halves_come_back():
    for values in ([], [0, 0, 5], [65_534, 65_535, 65_536, 131_070, 400_000, 400_000, 2**24 - 1], list(range(0, 2**24, 70_000)), list(range(0, 2**24, 900))):
        assert nj._unpacked(nj._packed(nj.np.array(values, dtype=nj.np.uint64))).tolist() == values


def test_columns_are_paired_together_and_not_one_by_one(monkeypatch):
    """A batch a column costs more than all else where the columns are many and short."""
    r = random.Random(6)
    long_, rows = 0, []
    for h in range(-3000, 3000):
        n = r.choice([1, 2, 2, 3, 5, nj.DENSE_COLUMN, nj.DENSE_COLUMN + 1]) if h % 10 == 0 else 2
        n = 5000 if h in (-3000, 17, 2999) else n
        long_ += n > nj.DENSE_COLUMN
        rows += [(h, d, r.randint(90, 110)) for d in r.sample(range(10_000), n)]
    want, stars, at = [], {}, 0
    while at < len(rows):
        to = at
        while to < len(rows) and rows[to][0] == rows[at][0]:
            to += 1
        if to - at > nj.DENSE_COLUMN:
            stars.setdefault(rows[at][1], set()).update(d for _, d, _ in rows[at + 1 : to])
        else:
            for x in range(at, to):
                for y in range(x + 1, to):
                    low, high = sorted((rows[x][2], rows[y][2]))
                    if 10 * low >= 9 * high:
                        want.append((*sorted((rows[x][1], rows[y][1])), int(nj._common(low, -(-9 * low // 10)))))
        at = to
    batches = [nj.pa.RecordBatch.from_arrays([nj.pa.array(list(x)) for x in zip(*rows[k : k + 1000])], names=["h", "key", "n"]) for k in range(0, len(rows), 1000)]
    for size in (1 << 16, 1500):
        monkeypatch.setattr(nj, "COLUMN_ROWS", size)
        got = list(nj._columns_to_pairs(9, 10)[0](iter(batches)))
        found = [x for b in got for x in zip(*b.to_pydict().values())]
        assert sorted(x[:3] for x in found if not x[3]) == sorted(want)
        assert {tuple(x[:2]) for x in found if x[3]} == {tuple(sorted((c, d))) for c, ds in stars.items() for d in ds}
        assert len(got) < long_ + 6 * len(batches)


def test_prefix_is_the_first_of_the_whole_order():
    r = nj.np.random.default_rng(7)
    halves = nj.np.unique(r.integers(0, 1 << 32, 3000, dtype=nj.np.uint64))
    order = nj.Order(halves[::2].astype(nj.np.uint32), r.integers(16, 5000, len(halves[::2])), halves[:100] << nj.np.uint64(32), nj.np.full(100, nj.HOT))
    level = dict(zip(order.short.tolist(), order.level.tolist()))
    hot_ones = set(order.h[order.hot].tolist())
    for size, of in ((1, halves), (3, halves[::2]), (40, halves), (700, halves), (1200, halves[::2]), (60, halves[1::2])):
        own = nj.np.sort(r.choice(of, size, replace=False)) << nj.np.uint64(32)
        need = -(-9 * size // 10)
        first = sorted(own.tolist(), key=lambda h: (level.get(h >> 32, -1), h))[: size - need + min(max(3, -(-size // 16)), need)]
        ordinary, hot = order.prefix(own, 9, 10)
        assert ordinary.tolist() == [h for h in first if h not in hot_ones] and hot.tolist() == [h for h in first if h in hot_ones]


def test_shuffles_of_the_counts_go_before_sets_are_shipped(spark, monkeypatch):
    """Their files are half as large as the documents, and would lie beside those of the columns and the sets."""
    blocks = spark.sparkContext._jsc.sc().env().blockManager().diskBlockManager()
    files = lambda: {x for x in blocks.getAllFiles().mkString("\n").split("\n") if x.endswith(".data")}
    made, left, hint = set(), [], nj._order_hint

    def counted(*args):
        before = files()
        order = hint(*args)
        made.update(files() - before)
        return order

    def links(docs, groups, *rest):
        for _ in range(100):
            if not made & files():
                break
            time.sleep(0.1)
        left.append(len(made & files()))
        return groups.selectExpr("id AS a", "id AS b")

    monkeypatch.setattr(nj, "_order_hint", counted)
    monkeypatch.setattr(nj, "_group_links", links)
    classes(spark, corpus(1, groups=2, copies=4, plain=10), n=3, num=90, den=100)
    assert made and left == [0]
