import random
import re

from rr.llm import near_dup


def brute(rows, k, percent=80):
    """Component of each (id, text) by comparing all pairs of sets."""
    sets = {}
    for i, t in rows:
        words = re.findall(r"[^\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m[0].lower(), t or ""))
        sets[i] = ({tuple(words[j : j + k]) for j in range(len(words) - k + 1)} or {tuple(words)}) if words else set()
    up = {i: i for i in sets}

    def top(x):
        while up[x] != x:
            x = up[x]
        return x

    ids = sorted(sets)
    for n, a in enumerate(ids):
        for b in ids[:n]:
            both = len(sets[a] & sets[b])
            if both and 100 * both >= percent * (len(sets[a]) + len(sets[b]) - both):
                x, y = top(a), top(b)
                up[max(x, y)] = min(x, y)
    return {i: (len(sets[i]), top(i)) for i in ids}


def check(df, k):
    rows = [(r.doc_id, r.text) for r in df.select("doc_id", "text").collect()]
    want = brute([r for r in rows if r[0] is not None], k)
    got = near_dup.near_duplicates(df, k).collect()
    assert len(got) == len(rows)
    for r in got:
        if r.doc_id is None:
            assert r.component_id is None and r.kept
        else:
            assert (r.n_shingles, r.component_id) == want[r.doc_id] and r.kept == (r.doc_id == r.component_id)


def test_tables(docs, messy, nothing):
    check(docs, 4)
    check(messy, 5)
    assert near_dup.near_duplicates(nothing).count() == 0


def test_chains_and_templates(spark):
    """Groups that hang together by links between members other than the least one."""
    r = random.Random(3)
    rows, at = [], 0
    for g in range(6):
        words = [f"g{g}w{j}" for j in range(120)]
        for _ in range(25):
            words = list(words)
            for _ in range(r.choice([1, 2, 3])):
                words[r.randrange(120)] = f"n{r.random()}"
            rows.append((at, " ".join(words)))
            at += 1
    r.shuffle(rows)
    check(spark.createDataFrame(rows, "doc_id long, text string"), 4)


def test_ids_with_several_texts(spark):
    """A document is linked by any of its texts, whichever is the least or greatest among them."""
    base = [f"w{i}" for i in range(60)]
    a, b, c = " ".join(base), " ".join(f"v{i}" for i in range(50)), " ".join(f"u{i}" for i in range(50))
    rows = [(1, a), (1, b), (2, a + " more"), (3, b + " x"), (4, c), (5, c + " y"), (5, ""), (6, b), (6, c), (7, "alone here"), (7, "alone here"), (8, None), (8, "zz")]
    for swap in (rows, rows[::-1]):
        got = near_dup.near_duplicates(spark.createDataFrame(swap, "doc_id long, text string"), 4).collect()
        assert len(got) == len(rows)
        assert {r.doc_id: {x.component_id for x in got if x.doc_id == r.doc_id} for r in got} == {1: {1}, 2: {1}, 3: {1}, 4: {1}, 5: {1}, 6: {1}, 7: {7}, 8: {8}}


def test_the_distance_is_guaranteed(spark):
    """Every pair of signatures within the distance shares a key; recall at a likeness of 0.8 is as stated."""
    import numpy as np

    from rr.llm.words import shingle_sets

    r = random.Random(9)
    shared = 0
    for _ in range(300):
        x = [r.randrange(1 << 64) for _ in range(near_dup.CHUNKS)]
        y = list(x)
        for j in r.sample(range(near_dup.CHUNKS * near_dup.LANES), near_dup.MAX_DISTANCE):
            y[j // 4] ^= r.randrange(1, 1 << 16) << 16 * (j % 4)
        lane = 0xFFFF
        shared += any(sum((p ^ q) >> 16 * k & lane != 0 for k in range(4)) <= near_dup.ERRORS for p, q in zip(x, y))
    assert shared == 300
    near = []
    for n in range(400):  # 4-word sets of 90 shingles, 10 of each their own: likeness 0.8
        words = [f"{n}w{i}" for i in range(93)]
        other = words[:83] + [f"{n}z{i}" for i in range(10)]
        sets, offsets = shingle_sets([" ".join(w).encode() for w in (words, other)], 4)
        one, two = (set(sets[offsets[i] : offsets[i + 1]].tolist()) for i in (0, 1))
        assert len(one & two) * 100 >= 80 * len(one | two)
        apart = 0
        for s in near_dup._signatures(sets, offsets):
            apart += sum(int(s[0] ^ s[1]) >> 16 * k & 0xFFFF != 0 for k in range(4))
        near.append(apart)
    assert max(near) <= near_dup.MAX_DISTANCE and abs(np.mean(near) / 56 - 0.2) < 0.02
