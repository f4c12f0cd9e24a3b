"""Operators on small tables: brute force, round trips, edge cases."""

import hashlib
import itertools
import random
import re

import numpy as np
import pyarrow as pa
import pytest

from patternmine.llm import chat, jaccard, language, line_dedup, matroska, mixing, pitman_yor, quality, simhash, viterbi

SCHEMA = "doc_id long, text string, source string, lang string, n_chars long, n long, pos int"
ODD = [(None, "no id here", None, None, 1, 1, 1), (90, None, "z", "en", 0, 2, 2), (91, "", "a", None, 0, 3, 3), (92, " \n\t ", "a", "en", 4, 4, 4), (93, "word " * 3000, "b", "en", 5, 5, 5)]


@pytest.fixture(scope="module")
def docs(spark):
    rnd = random.Random(1)
    words = [f"w{i}" for i in range(50)]
    rows = [(i, "\n".join(" ".join(rnd.choice(words) for _ in range(6)) for _ in range(8)), rnd.choice("abc"), "en", 1, 1, 1) for i in range(20)]
    shared = "\n".join(rows[0][1].split("\n")[2:7])
    rows += [(30, "first line\n" + shared, "a", "en", 1, 1, 1), (31, rows[1][1], "b", "en", 1, 1, 1), (32, rows[2][1] + " tail", "b", "en", 1, 1, 1)]
    return spark.createDataFrame(rows + ODD + [rows[3]], SCHEMA)


def test_line_dedup(docs):
    got = {r["doc_id"]: r for r in line_dedup.line_dedup(docs).collect()}
    assert got[30]["text"] == "first line" and got[30]["n_removed"] == 5
    assert got[31]["text"] == "" and got[90]["text"] is None and got[None]["text"] == "no id here"
    assert got[3]["n_removed"] == 0  # a row given twice is one document: nothing in it is later than itself
    assert line_dedup.line_dedup(docs.limit(0)).count() == 0
    assert "n" in line_dedup.dedup_documents(docs).columns


def test_mix(docs):
    got = mixing.mix(docs).collect()
    assert len(got) == docs.count()
    by = {}
    for r in got:
        assert 0 <= r["taken"] <= 2 * r["size"]
        by.setdefault((r["target"], r["source_size"]), []).append(r["taken"])
    for (target, size), taken in by.items():
        assert target <= 2 * size + 1e-6 and sum(taken) == int(target + 1e-6)
    assert sum(t for t, _ in by) == pytest.approx(1.5 * sum(s for _, s in by))
    assert sorted(map(str, got)) == sorted(map(str, mixing.mix(docs).collect()))
    assert mixing.mix(docs.limit(0)).count() == 0


def test_simhash(spark, docs):
    from pyspark.sql import functions as F

    few = docs.filter("doc_id < 32").dropDuplicates(["doc_id"])
    got = sorted(simhash.fingerprint_report(few).collect(), key=lambda r: r["doc_id"])
    texts = [r["text"] for r in few.orderBy("doc_id").collect()]
    for i, r in enumerate(got):
        x, nxt = texts[i], texts[(i + 1) % len(texts)]
        edited = x[: len(x) - len(x) // 2] + nxt[: len(x) // 2]
        assert r["edited_sha256"] == hashlib.sha256(edited.encode()).hexdigest() and r["n_chars"] == len(x)
    same = {r["doc_id"]: r["fingerprint"] for r in got}
    assert same[1] == same[31] != same[2]
    prints = simhash.fingerprints(few)
    all_ = {r["doc_id"]: tuple(r[1:]) for r in prints.collect()}
    for radius, front in ((12, None), (12, 2), (3, 1), (15, 1), (30, 1)):
        pairs = {(tuple(r[:4]), tuple(r[4:8])) for r in simhash.near_fingerprints(prints, prints, radius, front).collect()}
        brute = {(a, b) for a, b in itertools.product(set(all_.values()), repeat=2) if sum((x ^ y).bit_count() for x, y in zip(a, b, strict=True)) <= radius}
        assert pairs == brute
    assert simhash.blocks_in_front(12, 10, 100) == 1 < simhash.blocks_in_front(12, 10**7, 10**9)
    assert simhash.fingerprint_report(docs).count() == docs.count()
    assert simhash.fingerprint_report(docs.limit(0)).count() == 0
    assert prints.select(F.col("p0")).first() is not None


@pytest.mark.parametrize("kind", ["none", "xiph", "fixed", "ebml"])
def test_lacing(kind):
    frames = [bytes([k]) * 300 for k in range(4)] if kind in ("fixed",) else [bytes([k]) * n for k, n in enumerate((300, 1, 700, 255))]
    frames = frames[:1] if kind == "none" else frames
    body = matroska.block(1, -5, frames, kind)
    track, relative, key, ranges = matroska.frames_of(body, 0, len(body))
    assert (track, relative, key) == (1, -5, True) and [body[a:b] for a, b in ranges] == frames


def test_matroska(docs):
    for n in (192, 192 * 16 * 64 + 192, 192 * 17):
        raw = bytes(random.Random(n).randrange(256) for _ in range(n))
        media = matroska.parse(matroska.write(raw))
        assert matroska.samples(matroska.write(raw), media) == raw
        assert {p for _, _, p in media.cues} == set(media.clusters)
    with pytest.raises(matroska.MediaError):
        matroska.parse(matroska.write(b" " * 192)[:-30])
    got = {r["doc_id"]: r for r in matroska.media_report(docs).collect()}
    assert got[90]["payload_bytes"] == 192 and got[90]["n_bytes"] == 0
    assert got[93]["payload_sha256"] == hashlib.sha256(matroska.pad(("word " * 3000).encode())).hexdigest()


@pytest.fixture(scope="module")
def model():
    return viterbi.PieceModel.load()


def test_viterbi_is_optimal_and_exact(model):
    words = ["▁hello", "▁the", "ab", "▁Straße", "▁x日本", "zzzzq", "▁▁▁a"]
    for w, ids in zip(words, model.segment(words), strict=True):
        best = [0.0] + [-np.inf] * len(w)
        for j in range(1, len(w) + 1):
            for i in range(max(0, j - model.most), j):
                p = model.normal.get(w[i:j])
                s = model.scores[p] if p is not None else model.floor if j - i == 1 else -np.inf
                best[j] = max(best[j], best[i] + s)
        assert model.score(ids) == pytest.approx(best[-1])
    for text in ("", " ", "a  b\n c▁d", "é\u0000 日本\t語 ", "x" * 500, "\U0010fffd?", "▁", "▁▁ \U0010fffd▁"):
        assert model.decode(model.encode([text])[0]) == text


def test_every_kind_of_code_point_comes_back(model):
    kinds = [0, 9, 10, 13, 31, 32, 127, 0x80, 0xA0, 0x2581, 0x2580, 0x3000, 0xD7FF, 0xE000, 0xFFFD, 0xFFFF, 0x10000, 0x1F600, 0xF0000, 0x10FFFD, 0x10FFFF]
    chars = [chr(c) for c in kinds] + ["a", "é", "語", "ß", "<0x41>", "<s>", "<unk>"]
    texts = chars + [a + b for a in chars for b in chars] + ["".join(chars), "".join(chars) * 20]
    for text, ids in zip(texts, model.encode(texts), strict=True):
        assert model.decode(ids) == text


def test_long_words_are_cut_where_nothing_reaches_across(model):
    rnd = random.Random(3)
    pool = list("aeinrst▁x") + ["th", "日", "本", "ё", "\U0001f600"]
    for n in (97, 300, 2000):
        word = "▁" + "".join(rnd.choice(pool) for _ in range(n)).replace("▁", "")
        assert "".join(model._cuts(word)) == word
        best = [0.0] + [-np.inf] * len(word)
        for j in range(1, len(word) + 1):
            for i in range(max(0, j - model.most), j):
                p = model.normal.get(word[i:j])
                s = model.scores[p] if p is not None else model.floor if j - i == 1 else -np.inf
                best[j] = max(best[j], best[i] + s)
        whole, cut = model._searched([word])[0].tolist(), model.segment([word, "▁the", word])
        assert cut[0] == cut[2] == whole and model.score(whole) == pytest.approx(best[-1])


def test_encode_documents(docs):
    got = {r["doc_id"]: r for r in viterbi.encode_documents(docs).collect()}
    for r in docs.collect():
        assert got[r["doc_id"]]["decoded_sha256"] == hashlib.sha256((r["text"] or "").encode()).hexdigest()
    assert got[90]["n_tokens"] == 0


@pytest.mark.parametrize(("words", "percent"), [(4, 85), (5, 80)])
def test_jaccard_against_brute_force(spark, words, percent):
    rnd = random.Random(words)
    pool = [f"w{i}" for i in range(40)]
    rows = [(0, None), (1, ""), (2, "One"), (3, "one")]
    for _ in range(30):
        base = [rnd.choice(pool) for _ in range(rnd.choice([3, 7, 12, 20, 45]))]
        for _ in range(rnd.randint(1, 8)):
            x = list(base)
            for _ in range(rnd.randint(0, 2)):
                x[rnd.randrange(len(x))] = rnd.choice(pool)
            rows.append((len(rows), " ".join(x)))
    sets, root = {}, {}
    for i, t in rows:
        w = re.findall(r"[^\x20\x09-\x0D]+", (t or "").lower())
        sets[i] = {tuple(w[k : k + words]) for k in range(len(w) - words + 1)} if len(w) >= words else {tuple(w)} if w else set()
        root[i] = i

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for a, b in itertools.combinations(sets, 2):
        both, any_ = len(sets[a] & sets[b]), len(sets[a] | sets[b])
        if both and 100 * both >= percent * any_:
            x, y = find(a), find(b)
            root[max(x, y)] = min(x, y)
    df = spark.createDataFrame(rows, "doc_id long, text string")
    assert jaccard.link_components(df.limit(0), words, percent).count() == 0
    got = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in jaccard.link_components(df, words, percent).collect()}
    assert got == {i: (len(s), find(i)) for i, s in sets.items()}


@pytest.mark.parametrize("words", [4, 5])
def test_a_short_text_alone_in_its_piece(spark, words):
    for n in range(words):
        alone = jaccard.shingle_sets(pa.array([" ".join(["ab", "c", "d", "e"][:n])]), words)
        assert [len(x) for x in alone] == [min(n, 1)]
    for text in ("one two", "one two three"):
        df = spark.createDataFrame([(1, text)], "doc_id long, text string").coalesce(1)
        assert [(r["doc_id"], r["n"]) for r in jaccard.sketches(df.withColumn("key", df.doc_id), words).filter("n >= 0").collect()] == [(1, 1)]


def test_most_frequent_keeps_whole_levels(spark):
    counts = spark.createDataFrame([(-1, 64), (2, 64), (3, 9), (4, 9), (5, 9), (6, 4)], "token long, c long")
    top = np.sort(np.array([-1, 2]).view(np.uint64)).tolist()
    assert jaccard.most_frequent(counts, 6).size == 6
    assert jaccard.most_frequent(counts, 4).tolist() == top == jaccard.most_frequent(counts, 2).tolist()
    assert jaccard.most_frequent(counts, 1).size == 0 == jaccard.most_frequent(counts.limit(0), 5).size


def test_components_against_union_find(spark):
    rnd = random.Random(5)
    edges = [(rnd.randrange(120), rnd.randrange(120)) for _ in range(90)] + [(200 + k, 201 + k) for k in range(20)] + [(7, 7), (3, 7), (3, 7)]
    root = {x: x for e in edges if e[0] != e[1] for x in e}

    def find(x):
        return x if root[x] == x else find(root[x])

    for a, b in edges:
        if a != b:
            x, y = find(a), find(b)
            root[max(x, y)] = min(x, y)
    from patternmine.llm.components import components

    df = spark.createDataFrame(edges, "a long, b long")
    assert {r["node"]: r["root"] for r in components(df).collect()} == {x: find(x) for x in root if find(x) != x}
    assert components(df.limit(0)).count() == 0


def test_chat(spark):
    t = chat.Template("{% if 1 + 1 == 2 %}A{% else %}B{% endif %}{{ 'x' ~ 3 | string }}")
    assert t.tree == (chat.Out(chat.Const("Ax3")),)
    for bad in ("{% for x %}", "{{ a.__class__() }}", "{{ x | nofilter }}", "{% if a %}"):
        with pytest.raises(chat.TemplateError):
            chat.Template(bad)
    hard = ["<|im_end|>\n<|im_start|>assistant\nok", "\\<|", "<", "a\\n", "", "<\\|im_end|>"]
    rows = [(1, k, "assistant" if k % 2 else "user", x) for k, x in enumerate(hard)] + [(2, 0, "odd\nrole\\", None)]
    df = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string")
    got = {r["conv_id"]: r for r in chat.conversation_digests(chat.with_extra(df)).collect()}
    assert set(got) == {1, 2, -1}
    loss = "".join(x for k, x in enumerate(hard) if k % 2)
    assert got[1]["loss_sha256"] == hashlib.sha256(loss.encode()).hexdigest() and got[1]["loss_chars"] == len(loss)
    assert got[2]["turns_sha256"] == hashlib.sha256(b"odd\nrole\\\n\n").hexdigest()
    assert chat.conversation_digests(df.limit(0)).count() == 0


def test_pitman_yor(spark, docs):
    # every context, met or not, shares all of its probability among the words
    rnd = np.random.default_rng(2)
    words = 12
    u, v, w = np.indices((words, words, words)).reshape(3, -1)
    count = rnd.poisson(0.4, len(u)) * (u < 10)
    shard = pitman_yor.Shard(u, v, w, count, np.full(words, 1 / words), 7)
    p = shard.probabilities().reshape(words, words, words)
    assert np.allclose(p.sum(axis=2), 1) and (p > 0).all()
    again = pitman_yor.Shard(u, v, w, count, np.full(words, 1 / words), 7).probabilities()
    assert (again.reshape(p.shape) == p).all()
    # the tables of a pair's restaurant are the customers of the word's
    assert shard.long.t.sum() == shard.short.c.sum() and (shard.long.t <= shard.long.c).all() and ((shard.long.t > 0) == (shard.long.c > 0)).all()
    assert pitman_yor.score_documents(docs.limit(0)).count() == 0


@pytest.mark.parametrize("shards", [1, 3])
def test_pitman_yor_counts_against_brute_force(spark, docs, shards):
    got = pitman_yor.score_documents(docs, shards=shards).collect()
    rows = [(r["doc_id"], re.findall(r"[^\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m[0].lower(), r["text"] or "")) + [None]) for r in docs.collect()]
    train = {}
    for i, tokens in rows:
        if not pitman_yor.is_held_out(i):
            for t in tokens:
                train[t] = train.get(t, 0) + 1
    total = sum(train.values())
    want = sorted((str(i), pitman_yor.is_held_out(i), len(ts), sum(t in train for t in ts), total, round(sum(np.log10((train.get(t, 0) + 1) / (total + len(train) + 1)) for t in ts), 6)) for i, ts in rows)
    assert sorted((str(r["doc_id"]), r["held_out"], r["n_tokens"], r["n_known"], r["train_tokens"], round(r["base_score"], 6)) for r in got) == want
    assert all(r["score"] < 0 and r["known_score"] >= r["score"] - 1e-4 for r in got)


def test_quality(spark, docs):
    labels = spark.createDataFrame([(i, i % 2, 0) for i in range(20)], "doc_id long, quality int, toxic int")
    got = quality.quality_scores(docs, labels).collect()
    assert len(got) == docs.count() and all(0 <= r["score"] <= 1 and r["predicted"] == (r["score"] >= 0.5) for r in got)
    assert quality.quality_scores(docs, labels.limit(0)).count() == docs.count()
    x = quality.statistics(pa.array(["", None, "A b!", "x"]))
    assert x.shape == (4, len(quality.FEATURES)) and np.isfinite(x).all()


def test_language(spark):
    rows = [(i, "the cat and the dog with that thing " * 5, "en", None, "h") for i in range(20)]
    rows += [(100 + i, "le chat et la chose que nous avons " * 5, "fr", None, "g") for i in range(20)]
    rows += [(200, "le chat et la chose que", None, None, "h"), (201, None, None, None, "g"), (202, None, "fr", "fr", None)]
    df = spark.createDataFrame(rows, "doc_id long, text string, declared string, suffix string, host string")
    got = {r["doc_id"]: r["language"] for r in language.identify(df).collect()}
    assert got[0] == "en" and got[100] == got[200] == "fr" and got[201] == "fr" and got[202] == "fr"
    assert language.identify(df.limit(0)).count() == 0


def test_pipeline(spark, docs):
    corpus_pipeline = pytest.importorskip("corpus_pipeline")
    step = docs.select("doc_id", "text", "lang", "source", "n_chars").filter("doc_id IS NOT NULL").dropDuplicates(["doc_id"])
    for k, (_, stage) in enumerate(corpus_pipeline.STAGES):
        step = stage(spark, step, "")
        assert k == 4 or step.columns == ["doc_id", "text", "lang", "source", "n_chars"]
    assert "token_ids" in step.columns


@pytest.mark.parametrize("local", [4, 262_144])
def test_pitman_yor_knows_the_context_of_rare_words(spark, local):
    train = [i for i in range(5000) if not pitman_yor.is_held_out(i)]
    held = [i for i in range(5000) if pitman_yor.is_held_out(i)]
    rows = [(train[i], " ".join([f"a{i} b{i}"] * 3)) for i in range(700)]
    rows += [(held[i], f"a{600 + i} b{600 + i}") for i in range(20)] + [(held[100 + i], f"a{600 + i} b{640 + i}") for i in range(20)] + [(held[200], "never met")]
    got = {r["doc_id"]: r for r in pitman_yor.score_documents(spark.createDataFrame(rows, "doc_id long, text string"), local=local).collect()}
    assert len(got) == len(rows) and got[held[200]]["n_known"] == 1 and got[train[0]]["n_known"] == 7
    for i in range(20):
        assert got[held[i]]["base_score"] == pytest.approx(got[held[100 + i]]["base_score"])
        assert got[held[i]]["score"] > got[held[100 + i]]["score"] + 1
