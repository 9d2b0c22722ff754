import random

import pytest

from relsky.llm import similar_sets


def _shingles(text, width=5):
    w = text.lower().split()
    return {tuple(w[i : i + width]) for i in range(max(1, len(w) - width + 1))} if w else set()


def _brute(rows):
    """Components, and how many pairs are at 4/5 and above."""
    sets, parent, pairs = {i: _shingles(t or "") for i, t in rows}, {i: i for i, _ in rows}, 0
    for i in sorted(sets):
        for j in (j for j in sets if j < i):
            common = len(sets[i] & sets[j])
            if 5 * common >= 4 * (len(sets[i]) + len(sets[j]) - common):
                pairs += 1
                a, b = parent[i], parent[j]
                parent = {k: min(a, b) if v in (a, b) else v for k, v in parent.items()}
    return parent, pairs


def _near_the_limit(families, seed):
    """Copies with so many words changed that their similarity lies around 0.8, a common line in some."""
    rnd, out, line = random.Random(seed), [], " ".join(f"c{i}" for i in range(12))
    for _ in range(families):
        words = [f"w{rnd.randrange(3000)}" for _ in range(rnd.choice([6, 13, 40, 150, 400]))]
        for _ in range(3):
            copy = list(words)
            for at in rnd.sample(range(len(copy)), rnd.randint(0, max(1, len(copy) // 40))):
                copy[at] = f"e{rnd.randrange(10**9)}"
            out.append(" ".join(copy) + (" " + line if rnd.random() < 0.3 else ""))
    return list(enumerate([*out, None, "", "  "], 1))


def _groups(spark, rows):
    return {r.doc_id: r.component for r in similar_sets.similar_groups(spark.createDataFrame(rows, "doc_id long, text string")).collect()}


def test_every_pair_at_the_limit_is_linked(spark):
    rows = _near_the_limit(130, 5)
    expected, pairs = _brute(rows)
    found = _groups(spark, rows)
    assert pairs > 80 and all(found[i] == found[low] for i, low in expected.items())


def test_no_pair_below_the_limit_is_linked(spark):
    """Equal 64-bit prints do not make a link: a repeated line outweighs the rest, sets share little."""
    rnd = random.Random(3)
    line = " ".join(f"c{i}" for i in range(9))
    rows = [(i, " ".join([*(f"o{rnd.randrange(10**9)}" for _ in range(60)), *[line] * 40])) for i in range(30)]
    rows += [(100 + i, t) for i, t in _near_the_limit(40, 6)]
    expected, pairs = _brute(rows)
    assert pairs > 20 and _groups(spark, rows) == expected


@pytest.mark.parametrize("block", [7, 8_192])
def test_clusters_block_against_block(spark, block):
    from relsky.llm.components import connected_components

    rnd = random.Random(block)
    base = [f"w{i}" for i in range(120)]
    rows = []
    for i in range(60):  # one cluster of texts around the limit
        words = list(base)
        for at in rnd.sample(range(120), rnd.randint(0, 5)):
            words[at] = f"e{rnd.randrange(10**9)}"
        rows.append((i, " ".join(words)))
    links = similar_sets.set_links(spark.createDataFrame(rows, "node long, text string"), block=block)
    found = {r.node: r.component for r in connected_components(links).collect()}
    expected, pairs = _brute(rows)
    assert pairs > 60 and {i: found.get(i, i) for i, _ in rows} == expected


def test_rows_that_share_a_doc_id_are_judged_apart(spark):
    import corpus_pipeline

    base, other = [f"a{i}" for i in range(80)], " ".join(f"b{i}" for i in range(80))
    near = [" ".join([*base[:k], "z", *base[k + 1 :]]) for k in (0, 79)]
    rows = [(1, " ".join(base)), (2, near[0]), (2, other), (7, near[1]), (None, " ".join(base))]
    rows += [(9, " ".join(f"c{i}" for i in range(80))), (9, " ".join(f"c{i}" for i in range(81)))]  # near copies under one id
    got = corpus_pipeline.drop_near_copies(spark, spark.createDataFrame(rows, "doc_id long, text string"), "").collect()
    assert len(got) == 4
    assert {(r.doc_id, r.text) for r in got} > {(1, " ".join(base)), (2, other), (None, " ".join(base))}
    assert [r.doc_id for r in got].count(9) == 1


@pytest.mark.parametrize("block", [7, 8_192])
def test_proposed_links_are_checked_and_change_no_component(spark, block):
    """Right, wrong and unknown pairs are proposed; texts that right ones join are not compared, the others are."""
    from relsky.llm.components import connected_components

    rows = [(i, t) for i, t in _near_the_limit(60, 8)]
    rows += [(1000 + i, t) for i, t in rows[:3]]  # equal texts
    expected, pairs = _brute(rows)
    rnd = random.Random(1)
    some = [(i, low) for i, low in expected.items() if i != low and rnd.random() < 0.5]
    some += [(rnd.choice(rows)[0], rnd.choice(rows)[0]) for _ in range(200)] + [(1, 99_999)]
    links = similar_sets.set_links(
        spark.createDataFrame(rows, "node long, text string"), block=block, proposed=spark.createDataFrame(some, "src long, dst long")
    )
    found = {r.node: r.component for r in connected_components(links).collect()}
    assert pairs > 30 and {i: found.get(i, i) for i, _ in rows} == expected


def test_joined_texts_are_reached_together():
    import numpy as np

    sets = [np.arange(a, a + 100, dtype="<u8").tobytes() for a in (0, 2, 4, 500)]
    nodes, n = np.array([10, 11, 12, 13]), np.full(4, 100)
    plain = set(similar_sets.set_edges(nodes, n, sets))
    assert plain == {(11, 10), (12, 10)}
    assert set(similar_sets.set_edges(nodes, n, sets, np.array([5, 5, 7, 8]))) == plain
    assert set(similar_sets.set_edges(nodes, n, sets, np.array([5, 6, 7, 5]))) == {(13, 10), (11, 10), (12, 10)}


def test_near_dedup_stage_against_brute_force(spark):
    import corpus_pipeline

    rows = _near_the_limit(80, 11)
    expected, pairs = _brute(rows)
    got = corpus_pipeline.drop_near_copies(spark, spark.createDataFrame(rows, "doc_id long, text string"), "").collect()
    assert pairs > 40 and sorted(r.doc_id for r in got) == sorted(set(expected.values()))


def test_groups_of_odd_rows(spark):
    rows = [(1, None, "x"), (2, "", "y"), (None, "a b", None), (4, "one", "z"), (5, "one", "z"), (5, "two", None), (6, " ".join(f"v{i % 977}" for i in range(60_000)), "l")]
    got = similar_sets.similar_groups(spark.createDataFrame(rows, "doc_id long, text string, component string")).collect()
    assert sorted((r.doc_id, r.component) for r in got) == [(1, 1), (2, 1), (4, 4), (5, 4), (5, 4), (6, 6)]
    assert similar_sets.similar_groups(spark.createDataFrame([], "doc_id long, text string")).count() == 0
