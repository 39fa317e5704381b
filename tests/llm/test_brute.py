"""Queries that SQL can't express, against independent brute force; the pipeline on odd inputs."""

import hashlib
import math
import random
import re

import numpy as np
from dpmine import _tokenizer_assets
import pytest
from pyspark.sql import functions as F

from dpmine.llm import elias_fano, packing, pii, separator_scan, sharding, simhash, tokens, weak_supervision

WORDS = "the of and to in market river stone walks under tree small house green very old king reads book near window".split()


def prose(rng, n):
    return " ".join(rng.choice(WORDS) + rng.choice(["", "", "", ",", "."]) for _ in range(n))


def xxh64(data: bytes, seed: int) -> int:
    """The public algorithm, written out."""
    p = [11400714785074694791, 14029467366897019727, 1609587929392839161, 9650029242287828579, 2870177450012600261]
    mask = (1 << 64) - 1
    rot = lambda x, r: (x << r | x >> (64 - r)) & mask
    turn = lambda acc, lane: rot((acc + lane * p[1]) & mask, 31) * p[0] & mask
    at, n = 0, len(data)
    if n >= 32:
        acc = [(seed + p[0] + p[1]) & mask, (seed + p[1]) & mask, seed, (seed - p[0]) & mask]
        while at + 32 <= n:
            for k in range(4):
                acc[k] = turn(acc[k], int.from_bytes(data[at + 8 * k : at + 8 * k + 8], "little"))
            at += 32
        h = sum(rot(a, r) for a, r in zip(acc, (1, 7, 12, 18))) & mask
        for a in acc:
            h = ((h ^ turn(0, a)) * p[0] + p[3]) & mask
    else:
        h = (seed + p[4]) & mask
    h = (h + n) & mask
    while at + 8 <= n:
        h = (rot(h ^ turn(0, int.from_bytes(data[at : at + 8], "little")), 27) * p[0] + p[3]) & mask
        at += 8
    if at + 4 <= n:
        h = (rot(h ^ int.from_bytes(data[at : at + 4], "little") * p[0] & mask, 23) * p[1] + p[2]) & mask
        at += 4
    for b in data[at:]:
        h = rot(h ^ b * p[4] & mask, 11) * p[0] & mask
    for shift, q in ((33, p[1]), (29, p[2]), (32, None)):
        h ^= h >> shift
        h = h * q & mask if q else h
    return h


def test_simhash_fingerprints_and_components(spark):
    rng = random.Random(3)
    texts = [None, "", " \t", "One", "one", "one two", "ONE two three", "é è ê"]
    for _ in range(40):
        base = prose(rng, rng.randint(4, 90)).split(" ")
        texts.append(" ".join(base))
        for _ in range(3):
            copy = list(base)
            copy[rng.randrange(len(copy))] = "changed"
            texts.append(" ".join(copy))
    ids = rng.sample(range(10_000), len(texts))
    rows = [*zip(ids, texts), (None, texts[9]), (ids[5], texts[12])]
    want = []
    for _, text in rows:
        w = re.findall(r"[^\x20\x09-\x0D]+", "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in text or ""))
        grams = [" ".join(w[k : k + 3]) for k in range(len(w) - 2)] or ([" ".join(w)] if w else [])
        h = [xxh64(g.encode(), 42) for g in grams]
        want.append(sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h)))
    group = list(range(len(rows)))
    for i in range(len(rows)):
        for j in range(i):
            if (want[i] ^ want[j]).bit_count() <= 3 and group[i] != group[j]:
                a, b = group[i], group[j]
                group = [b if g == a else g for g in group]
    least = {g: min((k for (k, _), x in zip(rows, group) if x == g and k is not None), default=None) for g in set(group)}
    df = spark.createDataFrame(rows, "doc_id long, text string").withColumn("key", F.lit(1)).repartition(5)
    got = sorted(map(tuple, simhash.near_duplicates(df).collect()), key=repr)
    assert got == sorted(((k, f"{fp:016x}", least[g]) for (k, _), fp, g in zip(rows, want, group)), key=repr)
    assert len({g for g in group}) < len(rows) - 20


def slow_em(votes, rounds=400):
    """EM document by document, with plain loops."""
    n_rules = len(votes[0])
    share = [[(sum(v[j] == x for v in votes) / len(votes)) for x in (-1, 0, 1)] for j in range(n_rules)]
    norm = lambda r: [x / sum(r) for x in r]
    rates = [[norm([share[j][0] * a + 1e-3, share[j][1] + 1e-3, share[j][2] * b + 1e-3]) for j in range(n_rules)] for a, b in ((1.8, 0.2), (0.2, 1.8))]
    prior = [0.2, 0.8]
    for _ in range(rounds):
        post = []
        for v in votes:
            like = [prior[y] * math.prod(rates[y][j][v[j] + 1] for j in range(n_rules)) for y in (0, 1)]
            post.append([x / sum(like) for x in like])
        prior = [(sum(p[y] for p in post) + 1) / (len(votes) + 2) for y in (0, 1)]
        rates = [[norm([sum(p[y] for p, v in zip(post, votes) if v[j] == x) + 0.5 for x in (-1, 0, 1)]) for j in range(n_rules)] for y in (0, 1)]
        for x, side in ((0, 0), (2, 1)):
            for j in range(n_rules):
                if rates[side][j][x] < rates[1 - side][j][x]:
                    mean = prior[0] * rates[0][j][x] + prior[1] * rates[1][j][x]
                    rates[0][j][x] = rates[1][j][x] = mean
        rates = [[norm(r) for r in y] for y in rates]
    return [p[1] for p in post]


def test_quality_verdicts_against_a_slow_fit(spark):
    rng = random.Random(5)
    texts = [prose(rng, rng.randint(40, 160)) for _ in range(60)] + ["#$ %& ** || " * 40 for _ in range(12)] + ["BUY NOW !!! " * 30 + prose(rng, 30).upper() for _ in range(12)] + [None, "", "word " * 60, "a b c d " * 30]
    df = spark.createDataFrame([(k, t, -1, "x") for k, t in enumerate(texts)], "doc_id long, text string, n_words int, pattern string").repartition(3)
    judged = weak_supervision.judge(df)
    rules = weak_supervision.rules()
    rows = judged.select("doc_id", "n_words", "n_repeat_words", "base_failed", "kept", "posterior", *[v.alias(f"v{k}") for k, v in enumerate(rules.values())]).orderBy("doc_id").collect()
    votes = [tuple(r[f"v{k}"] for k in range(len(rules))) for r in rows]
    post = slow_em(votes)
    for r, p in zip(rows, post):
        w = re.findall(r"[^\x20\x09-\x0D]+", texts[r["doc_id"]] or "")
        failed = len(w) < 50 or 100 * r["n_repeat_words"] > 50 * len(w)
        assert r["n_words"] == len(w) and r["base_failed"] == failed
        assert abs(r["posterior"] - p) < 1e-4
        assert r["kept"] == (not failed and r["posterior"] >= 0.5)
    stay = weak_supervision.kept(df)
    assert stay.columns == df.columns and {r["n_words"] for r in stay.collect()} == {-1} and stay.count() == sum(r["kept"] for r in rows) > 20


def test_table_filling_turn_by_turn():
    names, slots = [f"shard {k}" for k in range(7)], 101
    want = [None] * slots
    orders = []
    for s in names:
        d = hashlib.sha256(s.encode()).digest()
        offset, step = int.from_bytes(d[:8], "big") % slots, int.from_bytes(d[8:16], "big") % (slots - 1) + 1
        orders.append([(offset + j * step) % slots for j in range(slots)])
        assert sorted(orders[-1]) == list(range(slots))
    while None in want:
        for k, order in enumerate(orders):
            free = [x for x in order if want[x] is None]
            if free:
                want[free[0]] = k
    assert sharding.fill_table(names, slots).tolist() == want


def test_placement_keeps_other_columns(spark):
    df = spark.createDataFrame([(k, k, "a" if k % 2 else None, 0, 1, 2) for k in range(50)] + [(None,) * 6], "doc_id long, slot int, grp string, hot_group int, hot_parts int, hot_salt int")
    owner = sharding.fill_table(["x", "y", "z"], 101)
    placed = sharding.place(df, F.col("doc_id"), owner)
    assert placed.count() == 51 and set(placed.columns) == {*df.columns, "shard"}
    spread = sharding.place_by_group(df, "grp", F.col("doc_id"), owner, 3)
    assert spread.count() == 51 and set(spread.columns) == {*df.columns, "shard"} and {r["hot_parts"] for r in spread.where("doc_id IS NOT NULL").collect()} == {1}


def test_select_range_reads_any_stretch():
    rng = np.random.default_rng(2)
    values = np.sort(rng.integers(0, 1 << 33, 2_000))
    code = elias_fano.EliasFano.load(elias_fano.EliasFano.of(values).dump())
    for low, high in [(0, 0), (0, 1), (255, 257), (256, 512), (1_999, 2_000), (0, 2_000), *(sorted(rng.integers(0, 2_001, 2).tolist()) for _ in range(50))]:
        assert code.select_range(low, high).tolist() == values[low:high].tolist()
    with pytest.raises(IndexError):
        code.select_range(5, 2_001)


def test_shards_are_read_by_many_tasks(spark):
    rng = random.Random(4)
    df = spark.createDataFrame([(k, prose(rng, 200)) for k in range(300)], "doc_id long, text string").repartition(4)
    manifest = elias_fano.write_shards(df, _tokenizer_assets.path("byte_bpe_50k.json"), "blank", 2, most_bytes=4_000)
    assert manifest.count() > 20 and elias_fano.read_shards(manifest).rdd.getNumPartitions() == manifest.count()


def test_packed_ids_are_the_librarys(spark):
    rng = random.Random(6)
    texts = [None, "", prose(rng, 20), "Größe, naïve! " * 40, prose(rng, 900)]
    path = _tokenizer_assets.path("word_bpe_49k.json")
    enc = tokens.PieceEncoder(path, None)
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    for r in packing.pack(df, path, "word", 1, capacity=256, with_ids=True).collect():
        ids = enc.whole(texts[r["doc_id"]] or "") + b"\x01\0\0\0"
        own = ids[4 * r["start"] : 4 * (r["start"] + r["length"])]
        assert r["piece"] * 256 == r["start"] and bytes(r["ids"]) == own and r["length"] == min(256, len(ids) // 4 - r["start"])


def test_flat_files_refuse_ids_that_do_not_fit(spark):
    df = spark.createDataFrame([(1, "some text")], "doc_id long, text string")
    with pytest.raises(Exception, match="doesn't fit"):
        separator_scan.write_flat(df, _tokenizer_assets.path("word_bpe_49k.json"), "word", 7, dtype="|u1")


def surrogates(spark, texts, **options):
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").withColumn("hash", F.lit(0)).withColumn("attempts", F.lit(0))
    out = pii.pseudonymise(df, "k", **options)
    assert out.columns == df.columns
    return [r["text"] for r in out.orderBy("doc_id").collect()]


@pytest.mark.parametrize("most", [0, 2_000])
def test_spellings_of_an_entity_share_its_surrogate(spark, most):
    got = surrogates(
        spark,
        [
            "Mrs Jane Smith came.", "Mrs Smith left; Mr Smith and Dr. Paul Smith stayed.", "write Jo.Doe@Ex.com or jo.doe@ex.com", "+49 (30) 1234-5678, +49 30 12345678, +493012345678",
            "IBAN DE89370400440532013000 or DE89 3704 0044 0532 0130 00", "4111 1111 1111 1111 is 4111111111111111", "at 2001:db8:0:0:0:0:2:1 and fe80::1:2ab", "Mrs Anna Smith, Mrs Clara Smith", None, "",
        ],
        most_literal=most,
    )
    family = got[0].split()[2]
    assert family != "Smith" and got[1] == f"Mrs {family} left; Mr {family} and Dr. {got[1].split()[7]} {family} stayed."
    a, b = got[2].removeprefix("write ").split(" or ")
    assert a.lower() == b and a[0].isupper() and a[3].isupper() and "Jo" not in a
    phones = got[3].split(", ")
    assert len({re.sub(r"\D", "", p) for p in phones}) == 1 and all(p.startswith("+49") for p in phones) and phones[0][4] == "(" and "1234" not in got[3]
    ibans = got[4].removeprefix("IBAN ").split(" or ")
    assert ibans[1].replace(" ", "") == ibans[0] and ibans[0][:2] == "DE" and "3704" not in ibans[0]
    moved = ibans[0][4:] + ibans[0][:4]
    assert int("".join(str(int(c, 36)) for c in moved)) % 97 == 1
    x, y = got[5].split(" is ")
    digits = [int(c) for c in y]
    assert x.replace(" ", "") == y != "4111111111111111" and sum(d if k % 2 else sum(divmod(2 * d, 10)) for k, d in enumerate(digits)) % 10 == 0
    assert "2001:db8" not in got[6] and "fe80" not in got[6] and re.fullmatch(r"at [0-9a-f:]+ and [0-9a-f]{4}::[0-9a-f]:[0-9a-f]{3}", got[6])
    anna, clara = (x.split()[1:] for x in got[7].split(", "))
    assert anna != clara and anna[1] == clara[1] == family and got[8:] == [None, ""]


def test_more_names_than_short_surrogates(spark):
    """Rounds end although more names collide than one attempt has surrogates for."""
    letters = "abcdefghijklmnopqrst"
    names = ["B" + a + b + c for a in letters for b in letters for c in letters][:3_000]
    df = spark.createDataFrame([(k, f"Mr {n} said") for k, n in enumerate(names)], "doc_id long, text string")
    space = F.concat(F.substring(F.md5(F.concat("entity", F.col("attempt").cast("string"))), F.lit(1), F.col("attempt") + 2), F.lit("x"))
    again = pii.retried(df, "k", space=space)
    assert again.count() > 2_000 and again.agg(F.max("attempt")).first()[0] < 12
    out = pii.pseudonymise(df, "k").select("text").distinct()
    assert out.count() == len(names)


def test_rewriting_repeated_rows_and_long_texts(spark):
    long = "filler words " * 30_000 + "mail a@b.example.com end"
    got = surrogates(spark, [long, long, "a@b.example.com"])
    assert got[0] == got[1] and got[0].endswith(got[2] + " end") and "b.example.com" not in got[0] and got[0].startswith("filler words filler")


@pytest.fixture(scope="module")
def corpus(spark, tmp_path_factory):
    rng = random.Random(8)
    vocabulary = ["".join(rng.choice("abcdefghijklmnop") for _ in range(rng.randint(3, 8))) for _ in range(800)] + ["the", "of", "and", "to", "in", "is"] * 60
    free = lambda n: " ".join(rng.choice(vocabulary) + ("." if rng.random() < 0.08 else "") for _ in range(n))
    texts = [free(rng.randint(80, 200)) for _ in range(30)]
    leak = "the first passage of the test asks how many stones lie in the river below the old mill"
    texts += [texts[0], texts[1] + " more", free(90) + " " + leak + " " + free(20), free(90) + " mail x@y.example.com", "short", "", None, "# $ % " * 60, free(3_000)]
    rows = [(k, t, "en", "s", len(t or ""), 7, "p", 1) for k, t in enumerate(texts)] + [(None, texts[3], None, None, None, None, None, None), (5, texts[5], "en", "s", 1, 7, "p", 1)]
    d = str(tmp_path_factory.mktemp("sf"))
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long, n_words int, pattern string, key int")
    docs.write.parquet(f"{d}/documents.parquet")
    spark.createDataFrame([(1, leak), (2, None)], "item_id long, text string").write.parquet(f"{d}/benchmark.parquet")
    return d, texts, docs


def test_pipeline_stages(spark, corpus):
    import corpus_pipeline as P

    d, texts, docs = corpus
    now, seen = docs, {}
    for name, stage in P.STAGES:
        out = stage(spark, now, d)
        if name != P.STAGES[-1][0]:
            assert out.columns == docs.columns
        path = f"{d}/out-{name}"
        out.write.parquet(path)
        now = seen[name] = spark.read.parquet(path)
    ids = {n: {r[0] for r in x.select("doc_id").collect()} for n, x in seen.items()}
    judged = weak_supervision.judge(docs.select("doc_id", "text")).where("kept").collect()
    assert ids["quality rules"] == {r["doc_id"] for r in judged} and not ids["quality rules"] & {34, 35, 36, 37}
    assert {r["n_words"] for r in seen["quality rules"].where("doc_id IS NOT NULL").collect()} == {7}
    before = {r["doc_id"]: r["text"] for r in seen["quality rules"].where("doc_id IS NOT NULL").collect()}
    grams = {k: {tuple(w[i : i + 5]) for i in range(len(w) - 4)} for k, w in ((k, t.lower().split()) for k, t in before.items())}
    gone = {k for k in grams if any(j < k and len(grams[j] & grams[k]) >= 0.8 * len(grams[j] | grams[k]) for j in grams)}
    left = seen["near copies"].collect()
    assert {30, 31} <= gone and {r["doc_id"] for r in left} - {None} == before.keys() - gone and sum(r["doc_id"] == 5 for r in left) == 1
    assert sum(r["text"] == texts[3] for r in left) == 1  # the row without an id is a copy of document 3
    assert ids["near copies"] - ids["benchmark leaks"] == {32}
    clean = {r["doc_id"]: r for r in seen["personal data"].collect()}
    assert "y.example.com" not in clean[33]["text"] and all(r["n_chars"] == len(r["text"]) for r in clean.values())
    assert all(r["text"] == texts[k] for k, r in clean.items() if k not in (None, 33))
    packed = seen["packing"].groupBy("sequence_id").agg(F.sum("length").alias("n")).collect()
    assert {r[0] for r in seen["packing"].select("doc_id").collect()} == ids["personal data"] and all(r["n"] <= 4_096 for r in packed)
    assert sorted(map(tuple, P.run(spark, d).select("doc_id", "piece", "length").collect()), key=repr) == sorted(map(tuple, now.select("doc_id", "piece", "length").collect()), key=repr)


def test_pipeline_on_no_documents(spark, corpus, tmp_path):
    import corpus_pipeline as P

    d, _, docs = corpus
    docs.limit(0).write.parquet(f"{tmp_path}/documents.parquet")
    spark.read.parquet(f"{d}/benchmark.parquet").write.parquet(f"{tmp_path}/benchmark.parquet")
    assert P.run(spark, str(tmp_path)).count() == 0
