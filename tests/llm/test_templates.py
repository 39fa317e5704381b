"""The template matcher against brute force on random Unicode texts, and on odd inputs."""

import random

import pytest

from dpmine.llm import template_match as T

LETTERS = "abcé ßÄmÑж中½²m³३٣۳İıǅﬁ_'’-"


def word(rng):
    return rng.choice([
        "apples", "market", "home", "before", "goes", "again", "plain", "passage", "the", "of", "m²", "½", "3", "3.5", "Tom", "Bob", "km", "drei", "McDonald", "USA", "naïve", "Straße", "l'eau",
        "".join(rng.choice(LETTERS) for _ in range(rng.randint(1, 5))),
    ])


def text(rng, n):
    return "".join(word(rng) + rng.choice([" ", " ", " ", " ", ". ", ",\n", "\n", "\t", " - ", "  ", " ", "; "]) for _ in range(n))


def brute(doc, item):
    """Whether doc holds a long enough run of the item's windows with one-to-one slots."""
    d, ds = T.canonical(doc)
    i, is_ = T.canonical(item)
    w = min(T.WINDOW, len(i))
    if w < T.LEAST_WORDS:
        return False
    ok = lambda slots, k: w - sum(s is not None for s in slots[k : k + w]) >= T.LEAST_WORDS
    kept = [k for k in range(len(i) - w + 1) if ok(is_, k)]
    for diagonal in range(-len(i), len(d) + 1):
        run = []
        for k in [*kept, None]:
            hit = k is not None and 0 <= k + diagonal <= len(d) - w and i[k : k + w] == d[k + diagonal : k + diagonal + w]
            if hit and (not run or k - run[-1] <= w and kept.index(k) == kept.index(run[-1]) + 1):
                run.append(k)
                continue
            for a in range(len(run)):
                for b in range(a, len(run)):
                    span, whole = run[b] + w - run[a], (a, b) == (0, len(run) - 1)
                    pairs = {(is_[k + p], ds[k + p + diagonal]) for k in run[a : b + 1] for p in range(w) if is_[k + p]}
                    if span >= (min(T.LEAST, len(i)) if whole else 2 * T.LEAST) and len(pairs) == len({x for x, _ in pairs}) == len({y for _, y in pairs}):
                        return True
            run = [k] if hit else []
    return False


@pytest.mark.parametrize("seed", [1, 2])
def test_against_brute_force_with_and_without_vocabulary(spark, seed):
    rng = random.Random(seed)
    items = [text(rng, rng.randint(3, 40)) for _ in range(25)]
    docs = [None, "", " ", "½ m²"]
    for _ in range(120):
        item = rng.choice(items).split(" ")
        low = rng.randint(0, len(item) - 1)
        part = " ".join(item[low : low + rng.randint(4, 60)])
        if rng.random() < 0.4:
            part = part.replace("Tom", "Sam").replace("3.5", rng.choice(["7", "3"]))
        docs.append(text(rng, rng.randint(0, 30)) + rng.choice(["", " ", ". "]) + part + " " + text(rng, rng.randint(0, 30)))
    want = {k: sorted(n for n, item in enumerate(items) if d and brute(d, item)) for k, d in enumerate(docs)}
    assert sum(map(bool, want.values())) > 25
    df = spark.createDataFrame(list(enumerate(docs)), "doc_id long, text string").repartition(3)
    its = spark.createDataFrame(list(enumerate(items)), "item_id long, text string")
    for options in ({}, {"most_terms": 0}):
        got = {r["doc_id"]: sorted(r["item_ids"] or []) for r in T.contamination(df, its, **options).collect()}
        assert got == want


def test_a_text_equal_to_an_item_is_found_whatever_it_holds(spark):
    body = "the wall of ½ m² is painted by the two workers McDonald and DeShawn before the evening 3 km from home ²³¼¾"
    df = spark.createDataFrame([(1, body), (2, "another wall")], "doc_id long, text string")
    its = spark.createDataFrame([(7, body)], "item_id long, text string")
    for options in ({}, {"most_terms": 0}):
        assert {r["doc_id"]: r["contaminated"] for r in T.contamination(df, its, **options).collect()} == {1: True, 2: False}


def test_runs_bridge_number_dense_windows_and_keep_their_consistent_part(spark):
    item = "compute the sum of all terms 1 2 3 4 5 6 and then divide the result by the last of them to get the mean"
    clash = "on this day the workers carry 3 stones and 5 bricks over to the north wall of the old town hall where they rest for a while before supper and talk about the long road that leads back to the river"
    df = spark.createDataFrame([(1, item), (2, clash.replace("3", "4").replace("5", "4")), (3, "4 stones and 4 bricks")], "doc_id long, text string")
    its = spark.createDataFrame([(0, item), (1, clash)], "item_id long, text string")
    got = {r["doc_id"]: (r["item_ids"], r["longest_span"]) for r in T.contamination(df, its).collect()}
    assert got[1] == ([0], len(T.canonical(item)[0]))
    assert got[2][0] == [1] and got[2][1] < len(T.canonical(clash)[0]) and got[3][0] is None


def test_clashing_names_repeated_rows_and_long_texts(spark):
    body = "a plain passage with enough ordinary words to be found without any slot inside it"
    rows = [(1, body, "x", "y", 1), (1, body, "x", "y", 1), (None, "so " + body, "x", "y", 1), (2, "filler words here " * 50_000, "x", "y", 1), (3, None, "x", "y", 1)]
    df = spark.createDataFrame(rows, "doc_id long, text string, hit_row string, key string, row int")
    its = spark.createDataFrame([(5, body), (5, body), (6, None)], "item_id long, text string")
    kept = T.clean(df, its)
    assert kept.columns == df.columns and sorted(r["doc_id"] for r in kept.collect()) == [2, 3]
    got = T.contamination(df.drop("row"), its).collect()
    assert len(got) == 5 and sum(r["contaminated"] for r in got) == 3 and all(r["item_ids"] == [5] for r in got if r["contaminated"])
    assert T.clean(df.limit(0), its).count() == 0 and T.clean(df, its.limit(0)).count() == 5
