import hashlib
import random

import numpy as np

from setplan.llm import exact_dedup, near_dedup


def _bare(text):
    return (text or "").encode().translate(None, b" \t\n\x0b\x0c\r")


def test_exact_groups(edge, nothing):
    rows = edge.collect()
    groups = {}
    for r in rows:
        groups.setdefault(_bare(r["text"]), []).append(r)
    got = exact_dedup.judge(edge).collect()
    assert len(got) == len(rows)
    for r in got:
        mates = next(g for k, g in groups.items() if hashlib.sha256(k).hexdigest() == r["text_sha256"])
        best = min(mates, key=lambda m: (-len(m["text"] or ""), m["doc_id"] is None, m["doc_id"] or 0))
        assert r["group_size"] == len(mates) and r["keep_id"] == best["doc_id"]
    assert sum(r["kept"] for r in got) == len(groups)
    kept = exact_dedup.deduplicate(edge)
    assert kept.columns == edge.columns and kept.count() == len(groups)
    assert exact_dedup.judge(nothing).count() == 0 and exact_dedup.deduplicate(nothing).count() == 0


def test_merge_in_many_rounds(spark):
    docs = spark.range(3000).selectExpr("id as doc_id", "concat('t', id % 700) as text").repartition(9)
    got = exact_dedup.merge_runs(exact_dedup._digested(docs, False), runs=30, fan_in=3).collect()
    assert len(got) == 700 and sum(r["copies"] for r in got) == 3000
    assert {r["doc_id"] for r in got} == set(range(700))


def _reference(rows, size, percent):
    sets = []
    for _, text in rows:
        words = (text or "").encode().lower().split()
        sets.append({tuple(words[i : i + size]) for i in range(len(words) - size + 1)} if len(words) >= size else {tuple(words)} - {()})
    up = list(range(len(rows)))

    def root(x):
        while up[x] != x:
            x = up[x]
        return x

    for i, a in enumerate(sets):
        for j in range(i):
            if a and sets[j] and 100 * len(a & sets[j]) >= percent * len(a | sets[j]):
                x, y = root(i), root(j)
                up[max(x, y)] = min(x, y)
    out = {}
    for i in range(len(rows)):
        out.setdefault(root(i), []).append(i)
    return sets, out


def _varied(seed, n):
    rng = random.Random(seed)
    words = [f"w{i}" for i in range(400)]
    base = [[rng.choice(words) for _ in range(rng.randint(3, 120))] for _ in range(n // 8)]
    rows = []
    for i in range(n):
        text = list(rng.choice(base))
        for _ in range(rng.choice([0, 0, 1, 2, 3, 6])):
            text[rng.randrange(len(text))] = rng.choice(words)
        rows.append((i, " ".join(text)))
    return rows


def test_near_groups_equal_brute_force(spark):
    rows = _varied(5, 400)
    rng = random.Random(9)
    rng.shuffle(rows)
    sets, groups = _reference(rows, 4, 80)
    got = {r["doc_id"]: r for r in near_dedup.judge(spark.createDataFrame(rows, "doc_id long, text string"), 4, 80).collect()}
    for members in groups.values():
        least = min(rows[i][0] for i in members)
        for i in members:
            assert got[rows[i][0]]["component_id"] == least and got[rows[i][0]]["n_shingles"] == len(sets[i])


def test_a_bucket_of_several_blocks(spark):
    """Links between blocks: few bands put hundreds of documents into one bucket, which is cut into blocks of four."""
    rng, rows = random.Random(3), []
    for k in range(12):  # one long passage in common; what differs decides
        own = [f"k{k}_{i}" for i in range(20)]
        for _ in range(8):
            mine = [w if rng.random() > 0.03 else f"z{rng.randint(0, 10**6)}" for w in own]
            rows.append((len(rows), " ".join([f"p{i}" for i in range(30)] + mine)))
    rng.shuffle(rows)
    frame = spark.createDataFrame(rows, "doc_id long, text string")
    for percent in (60, 80):
        _, groups = _reference(rows, 4, percent)
        got = {r["doc_id"]: r["component_id"] for r in near_dedup.judge(frame, 4, percent, bands=24, rows=1, block=4).collect()}
        for members in groups.values():
            assert {got[rows[i][0]] for i in members} == {min(rows[i][0] for i in members)}


def test_the_map_keeps_all_wanted_rows(spark):
    rows = spark.range(20_000).selectExpr("id as a", "id % 7 as b")
    wanted = rows.where("a % 11 = 3")
    found = {r["a"] for r in near_dedup._likely(rows, wanted, ["a", "b"]).collect()}
    want = {a for a in range(20_000) if a % 11 == 3}
    assert want <= found and len(found - want) < 20
    assert near_dedup._likely(rows, wanted.where("false"), ["a", "b"]).count() == 0


def test_signature_in_parts():
    e = np.random.default_rng(2).integers(0, 2**63, 500).astype(np.uint64)
    assert near_dedup.signature(e, 96).tolist() == near_dedup.signature(e, 96, at_once=37).tolist()


def test_near_edge_rows(edge, nothing):
    got = near_dedup.judge(edge, 4, 80).collect()
    assert len(got) == edge.count()
    by = {}
    for r in got:
        by.setdefault(r["doc_id"], []).append(r)
    assert by[1][0]["component_id"] == by[2][0]["component_id"] == 1
    assert all(by[i][0]["n_shingles"] == 0 and by[i][0]["component_id"] == i and by[i][0]["kept"] for i in (3, 4, 5))
    assert [r["component_id"] for r in by[6]] == [6, 6] and by[10][0]["component_id"] == 6
    kept = near_dedup.representatives(edge, 4, 80)
    assert kept.columns == edge.columns
    ids = [r["doc_id"] for r in kept.collect()]
    assert len([i for i in ids if i == 6]) == 1 and 2 not in ids and 10 not in ids and {3, 4, 5} <= set(ids)
    assert near_dedup.judge(nothing).count() == 0 and near_dedup.representatives(nothing).count() == 0


def test_signature_is_superminhash():
    """The vectorised rounds equal the element-by-element algorithm, and agreement estimates similarity."""
    rng = np.random.default_rng(1)
    m = 32

    def plain(elements):
        held = [2**64 - 1] * m
        for e in elements:
            places = list(range(m))
            for j in range(m):
                value = near_dedup.mix(np.array([e]) + np.uint64((2 * j + 1) * int(near_dedup._A) % 2**64))
                k = j + int(near_dedup.mix(value ^ near_dedup._B)[0] % np.uint64(m - j))
                places[j], places[k] = places[k], places[j]
                held[places[j]] = min(held[places[j]], (j << 56) | int(value[0] >> np.uint64(8)))
        return held

    for n in (1, 3, 40):
        e = rng.integers(0, 2**63, n).astype(np.uint64)
        assert near_dedup.signature(e, m).tolist() == plain(e)
    a = rng.integers(0, 2**63, 900).astype(np.uint64)
    b = np.concatenate([a[:800], rng.integers(0, 2**63, 100).astype(np.uint64)])
    assert abs((near_dedup.signature(a, 200) == near_dedup.signature(b, 200)).mean() - 0.8) < 0.1


def test_components_of_chains(spark):
    edges = [(f"{i:04d}".encode(), f"{i + 1:04d}".encode()) for i in range(300) if i != 150]
    random.Random(2).shuffle(edges)
    links = spark.createDataFrame(edges, "a binary, b binary").repartition(7)
    for at_once in (20, near_dedup.EDGES_AT_ONCE):  # of several rounds, and contracted by one task
        got = {bytes(r["node"]): bytes(r["label"]) for r in near_dedup.components(links, at_once).collect()}
        assert got == {f"{i:04d}".encode(): b"0000" if i <= 150 else b"0151" for i in range(1, 301) if i != 151}
