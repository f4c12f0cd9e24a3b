"""Rows, not ids, decide; each operator's method shows in its result."""

import random
import re
import time

import pytest
from pyspark.sql import functions as F

from patternmine.llm import jaccard, language, line_dedup, mixing, viterbi

DOCS = "doc_id long, text string, lang string, source string, n_chars long"


def lines(tag, n=6):
    return "\n".join(f"{tag} line number {i} of this text" for i in range(n))


def test_line_dedup_tells_rows_of_one_id_apart(spark):
    unique = lines("alone", 4)
    rows = [(1, lines("x")), (2, lines("x") + "\nmore"), (2, unique), (None, lines("y")), (None, lines("y") + "\nz"), (7, lines("y"))]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    got = [(r["doc_id"], r["n_removed"], r["text"]) for r in line_dedup.line_dedup(df).collect()]
    assert len(got) == 6 and (2, 0, unique) in got and (2, 6, "more") in got and (7, 6, "") in got
    assert sorted(n for d, n, _ in got if d is None) == [0, 6]
    kept = line_dedup.dedup_documents(df).collect()
    assert len(kept) == 5 - (1 if (None, 6, "") in got else 0) and unique in [r["text"] for r in kept]


def test_line_dedup_is_linear_in_the_text(spark):
    long = "\n".join(f"line {i} of a very long text" for i in range(50_000))
    df = spark.createDataFrame([(1, long), (2, "head\n" + long)], "doc_id long, text string")
    line_dedup.line_dedup(df.limit(0)).count()
    began = time.time()
    got = {r["doc_id"]: r for r in line_dedup.line_dedup(df).collect()}
    assert time.time() - began < 30
    assert got[1]["text"] == long and got[2]["text"] == "head" and got[2]["n_removed"] == 50_000


def test_language_rejects_rows_not_ids(spark):
    good = "the cat and the dog with that thing " * 5
    rows = [(i, good, "en", "h", 1) for i in range(20)] + [(3, "0101 ++ 77 ## 3141 == " * 30, None, "other", 1), (None, good, "en", "h", 1)]
    got = language.accepted_documents(spark.createDataFrame(rows, DOCS)).collect()
    assert sum(r["doc_id"] == 3 and r["text"] == good for r in got) == 1
    assert sum(r["doc_id"] is None for r in got) == 1


def test_languages_have_no_ceiling(spark, monkeypatch):
    rnd = random.Random(2)
    words = {f"l{k:02d}": ["".join(rnd.choice("abcdefghijklmnop") for _ in range(5)) for _ in range(12)] for k in range(9)}
    rows = [(100 * k + i, " ".join(rnd.choices(words[x], k=40)), x if i else None, None, f"h{k}") for k, x in enumerate(words) for i in range(6)]
    df = spark.createDataFrame(rows, "doc_id long, text string, declared string, suffix string, host string")
    whole = {r["doc_id"]: tuple(r)[1:] for r in language.identify(df).collect()}
    assert all(whole[100 * k][0] == x for k, x in enumerate(words))
    monkeypatch.setattr(language, "BLOCK_LANGUAGES", 2)
    parts = {r["doc_id"]: tuple(r)[1:] for r in language.identify(df).collect()}
    for i, x in whole.items():
        assert parts[i][0] == x[0] and parts[i][1] == pytest.approx(x[1]) and parts[i][2:] == x[2:]


def test_language_ties_go_to_the_first_name(spark):
    rows = [(1, "same words in both", "bb", None, "h"), (2, "same words in both", "aa", None, "h"), (3, None, None, None, None), (3, "", None, None, "h")]
    df = spark.createDataFrame([(*r, "x", 5) for r in rows], "doc_id long, text string, declared string, suffix string, host string, language string, n int")
    got = [(r["doc_id"], r["language"]) for r in language.identify(df).collect()]
    assert sorted(got) == [(1, "bb"), (2, "aa"), (3, "aa"), (3, "aa")]


def test_near_duplicates_keep_one_row_of_each_group(spark):
    a, b = " ".join(f"w{i}" for i in range(60)), " ".join(f"v{i}" for i in range(60))
    rows = [(5, a, "en", "s", 1), (5, b, "en", "s", 1), (6, a + " end", "en", "s", 1), (None, b, "en", "s", 1), (7, "", "en", "s", 0), (7, "", "en", "s", 0)]
    got = jaccard.first_of_each(spark.createDataFrame(rows, DOCS)).collect()
    assert sorted((r["doc_id"], r["text"]) for r in got) == sorted([(5, a), (5, b), (7, ""), (7, "")])
    links = jaccard.link_components(spark.createDataFrame(rows, DOCS)).collect()
    assert {(r["doc_id"], r["component_id"]) for r in links} == {(5, 5), (6, 5), (None, 5), (7, 7)}


def mixed(spark, sizes, **how):
    rows = [(i, " ".join(f"d{i}w{k}" for k in range(n)), "en", s, 1) for i, (s, n) in enumerate(sizes)]
    df = spark.createDataFrame(rows, DOCS)
    return df, rows, how


SIZES = [(s, n) for s, count in (("a", 12), ("b", 30), ("c", 3)) for n in [7, 19, 40, 3][:4] for _ in range(count)]


def test_the_schedule_equals_one_made_in_python(spark):
    df, _, _ = mixed(spark, SIZES)
    sized = df.select("doc_id", "source", mixing.count_words(F.col("text")).alias("size"), F.concat(F.lit("="), "source").alias("skey"))
    sources = mixing.source_targets(sized).cache()
    table = sorted(sources.collect(), key=lambda r: r["sid"])
    for points, point in ((mixing.golden, lambda i: i * mixing.PHI % 1.0), (mixing.van_der_corput, lambda i: int(f"{i:052b}"[::-1], 2) / 2**52)):
        got, n = mixing.full_schedule(sources, 8, points)
        need = {r["sid"]: -(-int(r["target"]) // 8) for r in table}
        total = sum(r["target"] for r in table)
        edges, high = [], 0.0
        for r in table:
            high += r["target"] / total
            edges.append((r["sid"], high))
        have, want = dict.fromkeys(need, 0), []
        for i in range(sum(need.values())):
            sid = next((s for s, h in edges if point(i) < h), edges[-1][0])
            if have[sid] < need[sid]:
                want.append((i, sid, have[sid]))
            have[sid] += 1
        head = sorted((r["slot"], r["sid"], r["rank"]) for r in got.collect())
        assert n == sum(need.values()) and [x for x in head if x[0] < n] == want
        tail = [x for x in head if x[0] >= n]
        assert len(head) == n and len(tail) <= 3 * len(need)
        # every first part is near the shares
        for k in range(10, n, 7):
            for r in table:
                seen = sum(1 for slot, sid, _ in want if slot < k and sid == r["sid"])
                assert abs(seen - k * r["target"] / total) <= 4


def test_the_schedule_decides_the_order(spark):
    df, rows, _ = mixed(spark, SIZES)
    how = {"block": 16}
    by = {r["doc_id"]: r for r in mixing.mix(df, **how).collect()}
    other = {r["doc_id"]: r for r in mixing.mix(df, points=lambda i: i * 0.0, **how).collect()}
    assert [by[i]["taken"] for i in by] == [other[i]["taken"] for i in by]
    assert any(by[i]["first_slot"] != other[i]["first_slot"] for i in by)
    # sources by turns with the golden ratio, one after another with a constant point
    mix = mixing.mix_documents(df, **how).collect()
    runs = lambda xs: 1 + sum(x != y for x, y in zip(xs, xs[1:], strict=False))
    assert runs([r["source"] for r in mix]) > 20
    firsts = {}
    for k, r in enumerate(mix):
        firsts.setdefault(r["doc_id"], k)
    slots = [by[i]["first_slot"] for i in sorted(firsts, key=firsts.get)]
    assert slots == sorted(slots)
    words = {}
    for r in mix:
        words[r["doc_id"]] = words.get(r["doc_id"], 0) + len(r["text"].split())
        assert rows[r["doc_id"]][1].startswith(r["text"])
    assert words == {i: r["taken"] for i, r in by.items() if r["taken"]}


def test_mixing_tells_rows_of_one_id_apart(spark):
    rows = [(1, " ".join(f"a{i}" for i in range(10)), "en", "s", 1), (1, " ".join(f"b{i}" for i in range(10)), "en", "s", 1)]
    mix = mixing.mix_documents(spark.createDataFrame(rows, DOCS)).collect()
    assert {r["text"][:1] for r in mix} == {"a", "b"} and sum(len(r["text"].split()) for r in mix) == 30
    same = mixing.mix_documents(spark.createDataFrame(rows[:1] * 4, DOCS)).collect()
    assert sum(len(r["text"].split()) for r in same) == 60
    assert len(mixing.mix(spark.createDataFrame(rows[:1] * 4, DOCS)).collect()) == 4


def test_decode_documents(spark):
    rows = [(1, "a  b\n c▁d"), (2, ""), (3, None), (3, "\U0010fffd?")]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    back = viterbi.decode_documents(viterbi.encode_documents(df)).collect()
    assert sorted((r["doc_id"], r["text"]) for r in back) == sorted((i, t or "") for i, t in rows)
    assert re.match("no tokenizer", str(pytest.raises(FileNotFoundError, viterbi.PieceModel.load, "/nowhere").value))


def test_fingerprint_bits_are_the_votes(spark):
    from patternmine.llm import simhash

    rnd = random.Random(4)
    rows = [(i, " ".join(rnd.choice(["Aa", "b", "cc", "d", "e"]) for _ in range(n))) for i, n in enumerate([0, 1, 2, 3, 9, 40, 200])] + [(3, "other text"), (3, "other text"), (9, None)]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    got = sorted((r["doc_id"], tuple(r[1:])) for r in simhash.fingerprints(df).collect())
    hashed = {}
    words = spark.createDataFrame([(w,) for w in ["aa", "b", "cc", "d", "e", "other", "text"]], "w string")
    for r in words.select("w", F.xxhash64("w").alias("h")).collect():
        hashed[r["w"]] = r["h"]
    pairs = [(a, b) for a in hashed for b in [*hashed, None]]
    frame = spark.createDataFrame([(a, b, hashed[a], hashed.get(b)) for a, b in pairs], "a string, b string, x long, y long")
    terms = {(r["a"], r["b"]): (r["h1"], r["h2"]) for r in frame.select("a", "b", F.xxhash64("x", "y").alias("h1"), F.xxhash64(F.lit(9), "x", "y").alias("h2")).collect()}
    want = set()
    for i, t in rows:
        w = (t or "").lower().split()
        runs = list(zip(w, w[1:], strict=False)) or [(w[0], None)] if w else []
        words_ = []
        for part in range(2):
            for half in (0, 32):
                words_.append(sum(1 << k for k in range(32) if 2 * sum((terms[x][part] >> (half + k)) & 1 for x in runs) > len(runs)))
        want.add((i, tuple(words_)))
    assert got == sorted(want)


def test_next_texts_over_many_buckets(spark, monkeypatch):
    from patternmine.llm import simhash

    monkeypatch.setattr(simhash, "BUCKET_ROWS", 3)
    ids = [1, 2, 3, 5, 8, 1000, 1001, 1002, 1003, 1004, 10**9, 10**9 + 1, 10**12, 10**12 + 7, 10**12 + 8]
    for knots in (1, 4, 4096):
        monkeypatch.setattr(simhash, "MOST_KNOTS", knots)
        rows = [(i, f"t{i}") for i in ids] + [(None, "none")]
        got = {r["doc_id"]: r["next_text"] for r in simhash.with_next(spark.createDataFrame(rows, "doc_id long, text string")).filter("ghost = 0").collect()}
        assert got == {None: None, **{a: f"t{b}" for a, b in zip(ids, ids[1:] + ids[:1], strict=True)}}
