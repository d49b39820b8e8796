"""Brute-force, round-trip and edge-case tests of the operators."""
import hashlib
import random
import zlib

import numpy as np
import pytest
from pyspark.sql import functions as F

from hopcore.llm import ann, common, html, language, mixing, neardup, packing, pii, quality, sharding, substrings

DOC = "doc_id long, text string, lang string, source string, n_chars long"


def rows(spark, texts):
    return spark.createDataFrame([(i, t, "en" if i % 2 else None, f"s{i % 3}" if i % 5 else None, len(t or "")) for i, t in enumerate(texts)], DOC)


def odd_texts():
    r = random.Random(3)
    word = lambda: "".join(r.choices("abcdeé", k=r.randint(1, 6)))
    base = [" ".join(word() for _ in range(r.randint(1, 120))) for _ in range(30)]
    out = [None, "", " \n\t ", "7", "x", *base, base[0], base[0], base[3][: len(base[3]) // 2] + " " + base[4], "ab " * 700, "a" * 500]
    for b in base[:8]:
        w = b.split()
        w[len(w) // 2] = "changed"
        out.append(" ".join(w))
    return out


def test_repeats_against_brute_force(spark):
    texts = odd_texts()
    seen, want = set(), {}
    for i, t in enumerate(texts):
        b = (t or "").encode()
        gone = [False] * len(b)
        for s in range(len(b) - 99):
            w = b[s:s + 100]
            if w in seen:
                gone[s:s + 100] = [True] * 100
            seen.add(w)
        runs = sum(g and (k == 0 or not gone[k - 1]) for k, g in enumerate(gone))
        want[i] = (len(b), sum(gone), runs, bytes(x for x, g in zip(b, gone) if not g))
    got = {r.doc_id: (r.n_bytes, r.n_removed, r.n_spans, bytes(r.kept)) for r in substrings.remove_repeats(rows(spark, texts)).collect()}
    assert got == want
    assert substrings.remove_repeats(rows(spark, []).limit(0)).count() == 0


@pytest.mark.parametrize("width", [2, 5])
def test_near_duplicates_against_brute_force(spark, width):
    texts = odd_texts()
    lower = lambda t: "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in t)
    sets = []
    for t in texts:
        w = neardup.WORDS.findall(lower(t or ""))
        sets.append({tuple(w[i:i + width]) for i in range(max(1, len(w) - width + 1))} if w else set())
    up = list(range(len(texts)))
    find = lambda x: x if up[x] == x else find(up[x])
    for i, a in enumerate(sets):
        for j in range(i):
            if a and sets[j] and 100 * len(a & sets[j]) >= 80 * len(a | sets[j]):
                x, y = sorted((find(i), find(j)))
                up[y] = x
    want = {i: (len(s), find(i)) for i, s in enumerate(sets)}
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in neardup.near_duplicates(rows(spark, texts), width).collect()}
    assert got == want
    assert neardup.near_duplicates(rows(spark, []).limit(0)).count() == 0


def test_sharding_covers_everything(spark):
    got = sharding.shard(rows(spark, odd_texts() * 8), 7).collect()
    assert len(got) == 8 * len(odd_texts())
    load = {}
    for r in got:
        load.setdefault(r["shard"], []).append(r)
    assert sorted(load) == list(range(7))
    for part in load.values():
        assert sorted(r["slot"] for r in part) == list(range(len(part)))
    by = [sum(r["size"] for r in p) for p in load.values()]
    assert max(by) - min(by) <= 2 * 2200
    assert sharding.shard(rows(spark, []).limit(0), 4).count() == 0


def test_mixing_reaches_targets(spark):
    d = rows(spark, odd_texts() * 6)
    got = mixing.mix(d)
    per = got.groupBy("source").agg(F.first("target").alias("t"), F.sum(F.col("size") * F.col("copies")).alias("w"), F.max("copies").alias("c"), F.max("size").alias("m")).collect()
    for r in per:
        assert abs(r["w"] - r["t"]) <= r["m"] and r["c"] <= 2
    assert sum(r["t"] for r in per) == pytest.approx(1.5 * got.agg(F.sum("size")).first()[0])
    assert sorted(map(tuple, got.collect()), key=str) == sorted(map(tuple, mixing.mix(d).collect()), key=str)
    assert mixing.mix(rows(spark, []).limit(0)).count() == 0


def test_base_rules_against_plain_python(spark):
    texts = [*odd_texts(), "one two three four one two three\nsame line\nsame line\n \n#*%", "w " * 80]
    for r in quality.base(rows(spark, texts)).collect():
        t = texts[r["doc_id"]] or ""
        w = neardup.WORDS.findall(t)
        win = [tuple(w[i:i + 3]) for i in range(len(w) - 2)]
        twice = {i + k for i, x in enumerate(win) if win.count(x) > 1 for k in range(3)}
        lines = [x for x in t.split("\n") if neardup.WORDS.search(x)]
        assert (r["n_words"], r["word_chars"], r["n_symbols"], r["n_dup_lines"], r["n_repeat_words"]) == (
            len(w), sum(map(len, w)), sum(c in "#*$%&|<>" for c in t), len(lines) - len(set(lines)), len(twice))


def test_packing_is_whole_and_tight(spark):
    d = rows(spark, [*odd_texts(), "word " * 9000, "word " * 9000])
    p = packing.pieces(d).collect()
    got = packing.pack(packing.pieces(d)).collect()
    key = lambda r: (r["doc_id"], r["piece"], r["start"], r["length"], r["ids_crc32"])
    assert sorted(map(key, p)) == sorted(map(key, got))
    seqs = {}
    for r in got:
        seqs.setdefault(r["sequence_id"], []).append((r["offset"], r["length"]))
    for s in seqs.values():
        at = 0
        for o, n in sorted(s):
            assert o == at
            at += n
        assert at <= 4096
    assert len(seqs) <= -(-sum(r["length"] for r in got) // 4096) + 1
    none = [r for r in got if r["doc_id"] == 0]
    assert none[0]["length"] == 1 and none[0]["ids_crc32"] == zlib.crc32(np.array([1], "<u4").tobytes())


def test_search_recall(spark):
    d = spark.read.parquet("/root/testdata/sf0.01/embeddings.parquet")
    x = d.orderBy("vec_id").toPandas()
    v, ids = np.stack(x["embedding"]).astype(float), x["vec_id"].to_numpy()
    u = v / np.linalg.norm(v, axis=1, keepdims=True)
    got = ann.search(d, lambda i: i % 50 == 0).toPandas()
    hit = total = 0
    for q in np.flatnonzero(ids % 50 == 0):
        s = u @ u[q]
        s[q] = -2
        best = set(ids[np.lexsort((ids, -s))[:5]])
        mine = got[got["query_id"] == ids[q]]
        assert len(mine) == 5
        hit += len(best & set(mine["vec_id"]))
        total += 5
    assert hit / total >= 0.9
    bad = spark.createDataFrame([(0, [1.0, 2.0]), (1, None), (2, [0.0, 0.0]), (3, [float("nan"), 1.0]), (4, [2.0, 4.0])], "vec_id long, embedding array<float>")
    assert [(r["query_id"], r["vec_id"]) for r in ann.search(bad, lambda i: i % 50 == 0).collect()] == [(0, 4)]


def test_search_is_exact_on_other_rows(spark):
    """Crowds of near copies that share their codes, directions without clusters, and lengths whose squares overflow or vanish."""
    r = np.random.default_rng(5)
    crowd = np.repeat(r.normal(size=(3, 24)), 700, axis=0) + 1e-4 * r.normal(size=(2100, 24))
    v = np.concatenate([crowd, r.normal(size=(900, 24))]) * 10.0 ** r.choice([-200, 0, 200], size=3000)[:, None]
    v[50] = v[0]
    got = ann.search(spark.createDataFrame([(i, x.tolist()) for i, x in enumerate(v)], "vec_id long, embedding array<double>"), lambda i: i % 50 == 0)
    got = got.orderBy("query_id", "rank").toPandas()
    u = v / np.abs(v).max(1, keepdims=True)
    u /= np.linalg.norm(u, axis=1, keepdims=True)
    for q in range(0, 3000, 50):
        s = u @ u[q]
        s[q] = -2
        mine = got[got["query_id"] == q]
        assert mine["rank"].tolist() == [1, 2, 3, 4, 5]
        assert np.allclose(mine["score"], np.sort(s)[::-1][:5], rtol=0, atol=1e-12)
        assert np.allclose(mine["score"], s[mine["vec_id"]], rtol=0, atol=1e-12)


def test_pseudonyms_round_trip():
    for s, f in (("4785380592391139", pii.swap_card), ("10.1.2.3", pii.swap_ip), ("Ann.19é@mail5.example.com", pii.swap_mail)):
        assert f(s) != s and f(f(s), back=True) == s and len(f(s)) >= 7
    assert pii.swap_date(pii.swap_date("1984-02-29", "%Y-%m-%d"), "%Y-%m-%d", back=True) == "1984-02-29"
    t, n = pii.scrub("call +1 (743) 555-3824 or a.b@mail.example.com, 152.143.123.131, a.b@mail.example.com")
    assert n == 4 and "555-3824" not in t and "a.b@" not in t and "152.143.123.131" not in t
    assert t.split(" or ")[1].split(",")[0] == t.rsplit(", ", 1)[1]
    assert pii.scrub(None) == (None, 0) and pii.scrub("plain words") == ("plain words", 0)


def test_language_held_out(spark):
    d = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    vocab = language.vocabulary()
    got = language.predict(d, language.train(d.where(~language.held_out()), vocab)).join(d.select("doc_id", "lang"), "doc_id").where(language.held_out())
    n, ok = got.count(), got.where("lang = lang_pred").count()
    assert ok / n > 0.9
    odd = {r["doc_id"]: r["lang_pred"] for r in language.predict(rows(spark, [None, "", "12 !", "the"]), language.train(d, vocab)).collect()}
    assert odd[0] == odd[1] == odd[2] == "und" and odd[3] != "und"


def test_pages():
    page = ("<html><head><title>T</title><script>var a='<p>no</p>';</script></head><body><nav><a href=x>Home</a></nav>"
            "<div class='ad'>Buy now, it is cheap and good.</div><article><h1>Head &amp; more</h1><p>First <b>bold</b>\n text, with words. And more."
            "<p>Second one, also with words, really.</p></article><div class=\"comments\"><p>I like it, thanks a lot.</p></div><footer>&copy; x</footer></body></html>")
    assert html.extract(page) == "Head & more\n\nFirst bold text, with words. And more.\n\nSecond one, also with words, really."
    assert html.extract(None) == html.extract("") == "" and html.extract("<<p <b>broken").strip()
    assert hashlib.sha256(html.extract(page).encode()).hexdigest() == hashlib.sha256(html.extract(page).encode()).hexdigest()


@pytest.mark.parametrize("kind", ["rare", "frequent"])
def test_near_duplicates_in_a_crowded_region(spark, monkeypatch, kind):
    """Texts on one template just below the threshold; true pairs are told apart by a few rare or a few frequent words."""
    monkeypatch.setattr(neardup, "BLOCK", 64, raising=False)
    r, texts = random.Random(5), []
    base = [f"t{i}" for i in range(350)]
    if kind == "rare":
        for i in range(200):
            same = [f"p{i}w{k}" for k in range(12)]
            texts += [" ".join([*base, *same, *(f"q{i}{s}w{k}" for k in range(38))]) for s in "ab"]
    else:
        for i in range(400):
            own = r.sample(range(60), 10)
            texts.append(" ".join([*base[:330], *(f"f{x}w{k}" if k else f"u{i}x{x}" for x in own for k in range(8))]))
    sets = []
    for t in texts:
        w = t.split()
        sets.append(set(zip(w, w[1:])))
    up = list(range(len(texts)))
    find = lambda x: x if up[x] == x else find(up[x])
    for i, a in enumerate(sets):
        for j in range(i):
            if 100 * len(a & sets[j]) >= 80 * len(a | sets[j]):
                x, y = sorted((find(i), find(j)))
                up[y] = x
    want = {i: find(i) for i in range(len(texts))}
    assert 1 < len(set(want.values())) < len(texts)
    assert {r.doc_id: r.component_id for r in neardup.near_duplicates(rows(spark, texts), 2).collect()} == want


def test_near_duplicates_bound_what_is_shuffled_at_once(spark):
    """Rows that share few rare shingles take no sets along; in slices the same pairs are confirmed as at once."""
    r = np.random.default_rng(2)
    base, own = np.arange(100), lambda i: 10_000 * i + np.arange(1_000, 1_100)
    kept = [r.permutation(100)[:97] for _ in range(6)]
    sets = {i: np.sort(np.concatenate([base[k], own(i + 1)[:3]])) for i, k in enumerate(kept)}  # similar to each other
    sets |= {i: np.sort(np.concatenate([base[i:i + 5], own(i + 1)[:95]])) for i in range(6, 20)}  # a few in common
    similar = {(a, b) for a in sets for b in sets if a < b and 100 * len(np.intersect1d(sets[a], sets[b])) >= 80 * len(np.union1d(sets[a], sets[b]))}
    first = {i: v[:len(v) - -(-len(v) * 80 // 100) + 1].tolist() for i, v in sets.items()}
    frame = spark.createDataFrame([(i, i, len(v), first[i]) for i, v in sets.items()], "id long, c long, s int, rare array<long>")
    pairs = neardup.cut(neardup.sharing(frame, 80))
    assert similar == {tuple(p) for p in pairs.collect()} and 0 < len(similar) < sum(bool(set(first[a]) & set(first[b])) for a in sets for b in sets if a < b)
    full = spark.createDataFrame([(i, v.astype(np.uint64).tobytes()) for i, v in sets.items()], "id long, x binary")
    every = neardup.cut(frame.selectExpr("id AS a").crossJoin(frame.selectExpr("id AS b")).where("a < b"))
    assert neardup.slices(16_000, 20, 190, 1 << 30) == 1 < neardup.slices(16_000, 20, 190, 30_000) <= 6
    for most in (1 << 30, 30_000):
        assert {tuple(p) for p in neardup.confirm(every, full, 80, most).collect()} == similar
    assert neardup.confirm(every.limit(0), full.limit(0), 80, 1 << 30).count() == 0


@pytest.mark.parametrize("text", ["paid 4785380592391139 12/27", "item 3 4785380592391139", "4785 3805 9239 1139 12 3", "1 4785380592391139 4785380592391139 2"])
def test_card_beside_other_numbers(text):
    out, n = pii.scrub(text)
    new = pii.swap_card("4785380592391139")
    plain = "".join(c for c in out if c.isdigit())
    assert n == text.replace(" ", "").count("4785380592391139") and new in plain and "4785380592391139" not in plain
    assert plain == "".join(c for c in text if c.isdigit()).replace("4785380592391139", new)


@pytest.mark.parametrize("tag", ['body class="has-sidebar"', 'div class="no-comments"', 'div style="overflow: hidden"', 'body class="sidebar"', 'div title="not hidden"'])
def test_loose_matches_keep_their_text(tag):
    noise = '<p class="ad">Buy now, really.</p><p hidden>Not shown, really.</p><p class="big sidebar">Aside, really.</p>'
    assert html.extract(f"<{tag}><p>A sentence, with marks, that stays.</p>{noise}</{tag.split()[0]}>") == "A sentence, with marks, that stays."


def test_repeated_ids_with_other_texts(spark):
    a, b = "first text, long enough to hold a window of a hundred bytes, and some more words to be on the safe side. " * 2, "another, quite different one; also long enough for windows of a hundred bytes, which must all stay in place here."
    got = sorted((r.n_bytes, r.n_removed) for r in substrings.remove_repeats(spark.createDataFrame([(1, a), (1, b), (1, b)], "doc_id long, text string")).collect())
    assert got == sorted([(len(a), len(a) - 105 if len(a) // 2 == 105 else len(a) - len(a) // 2), (len(b), 0), (len(b), len(b))])


def test_packing_ids_equal_the_tokenizer():
    from hopcore import _tokenizer_assets

    ids, r = packing.Ids(_tokenizer_assets.path("word_bpe_49k.json")), random.Random(4)
    alphabet = "aB'sé½²Ωẞßİıǅ \t\n\x0b\x1c\x85\xa0 –’<|endoftext|>😀漢字0 9'll'RÉﬁK\u0301"
    for k in range(3000):
        s = "".join(r.choice(alphabet) for _ in range(r.randint(0, 30))) + ("<|endoftext|> it's" if k % 9 == 0 else "")
        assert np.frombuffer(ids.of(s), "<u4").tolist() == ids.tok.encode(s, add_special_tokens=False).ids
    assert ids.of(None) == ids.of("") == b""


def test_evolution_beats_best_fit_decreasing():
    """Triples that fill bins exactly: crossover and selection close bins that sorting alone leaves open."""
    r, size = random.Random(2), []
    for _ in range(200):
        a = r.randint(1050, 1900)
        b = r.randint(1050, min(1900, 4096 - a - 1050))
        size += [a, b, 4096 - a - b]
    first = packing.founders(size, 4096, 4, random.Random(1))
    after = packing.evolve(size, first, rounds=30)
    sorted_fit = packing.best_fit([], sorted(range(len(size)), key=lambda i: -size[i]), size, 4096)
    assert len(after[0]) < min(len(x) for x in first) and len(after[0]) < len(sorted_fit)
    for bins in after:
        assert sorted(i for b in bins for i in b) == list(range(len(size))) and all(sum(size[i] for i in b) <= 4096 for b in bins)


def test_forward_sum_equals_enumeration():
    import itertools

    number = {"a": 2, "b": 3, "ab": 4, "ba": 5, "aba": 6}
    table = np.random.default_rng(1).random((7, 2)) * 0.3
    table[0] = 0
    for word in ("a", "abab", "abcab", "bbaaba"):
        total, used = np.zeros(2), np.zeros(7)
        for bits in itertools.product([0, 1], repeat=len(word) - 1):
            at = [0, *(i + 1 for i, b in enumerate(bits) if b), len(word)]
            pieces = [number.get(word[i:j], 1 if j - i == 1 else 0) for i, j in zip(at, at[1:])]
            x = np.prod(table[pieces], axis=0)
            total += x
            used += np.bincount(pieces, minlength=7) * x[0] * (0 not in pieces)
        assert np.allclose(language.word_scores([word], number, table)[word], np.log(total))
        got = language.expected(language.Lattice([word], number, 1), table[:, 0], np.ones(1), 7)
        assert np.allclose(got, used / total[0])


def test_language_edges(spark):
    d = spark.createDataFrame([(i, t, lang) for i, (t, lang) in enumerate([("the cat and the dog", "en"), ("der hund und die katze", "de")] * 4)], "doc_id long, text string, lang string")
    model = language.train(d, language.vocabulary())
    odd = spark.createDataFrame(list(enumerate(["½ ² 12", "a" * 20000, "x" * 3000 + " und die", None, "der ½ hund"])), "doc_id long, text string")
    got = {r["doc_id"]: r for r in language.predict(odd, model).collect()}
    assert [got[i]["lang_pred"] == "und" for i in range(5)] == [True, False, False, True, False] and got[4]["lang_pred"] == "de"
    assert all(0 <= r["score"] <= 1 for r in got.values())
    none = d.withColumn("lang", F.lit(None).cast("string"))
    assert language.stage_language(spark, none, "").count() == 8
    kept = language.stage_language(spark, d.unionByName(spark.createDataFrame([(0, "12", "en")], d.schema)), "")
    assert kept.count() == 8 and kept.columns == d.columns


def test_mixing_ends_near_its_targets(spark):
    r = random.Random(6)
    texts = ["w " * r.choice([20, 30, 50, 80, 200, 900, 3000]) for _ in range(400)]
    per = mixing.mix(rows(spark, texts)).groupBy("source").agg(F.first("target").alias("t"), F.sum(F.col("size") * F.col("copies")).alias("w")).collect()
    assert all(abs(x["w"] - x["t"]) <= 0.02 * x["t"] for x in per)


def test_numbers_stay_in_their_rule():
    for k in range(300):
        s = f"{k % 665 + 1:03d}-{k % 99 + 1:02d}-{k * 31 % 9999 + 1:04d}"
        t = pii.swap_ssn(s)
        assert pii.SSN.fullmatch(t) and pii.swap_ssn(t, back=True) == s
    t, n = pii.scrub("on 12/25/1999.")
    assert n == 1 and t != "on 12/25/1999." and pii.swap_slashed(t[3:13], back=True) == "12/25/1999"
    assert pii.scrub("call 743-555-3824", b"one key")[0] != pii.scrub("call 743-555-3824", b"another")[0]


def test_pipeline_stages_keep_columns_and_bear_clashing_names(spark, tmp_path):
    import corpus_pipeline

    d = rows(spark, [*odd_texts(), "tél. 743-555-3824, der hund und die katze"]).withColumn("copies", F.lit(7)).withColumn("_p", F.lit("x")).withColumn("take", F.lit(None).cast("int"))
    d.write.parquet(str(tmp_path / "documents.parquet"))
    for name, stage in corpus_pipeline.STAGES[:-1]:
        got = stage(spark, d, str(tmp_path))
        assert got.columns == d.columns and got.count() > 0, name
        assert stage(spark, d.limit(0), str(tmp_path)).count() == 0, name
    out = corpus_pipeline.run(spark, str(tmp_path))
    assert out.count() > 0 and out.groupBy("sequence_id").agg(F.sum("length").alias("n")).where("n > 4096").isEmpty()


def covered(texts):
    """(removed bytes, removed runs) of each text in order, by definition."""
    seen, out = set(), []
    for t in texts:
        b = t.encode()
        gone = [False] * len(b)
        for s in range(len(b) - 99):
            if b[s:s + 100] in seen:
                gone[s:s + 100] = [True] * 100
            seen.add(b[s:s + 100])
        out.append((sum(gone), sum(g and (k == 0 or not gone[k - 1]) for k, g in enumerate(gone))))
    return out


@pytest.mark.parametrize("crowd", [4096, 3])
def test_repeats_of_a_passage_in_varied_surroundings(spark, monkeypatch, crowd):
    monkeypatch.setattr(substrings, "CROWD", crowd)
    r = random.Random(7)
    word = lambda: "".join(r.choices("abcdefgh", k=r.randint(2, 7)))
    passage = [word() for _ in range(60)]
    texts = []
    for i in range(60):
        w = list(passage)
        for _ in range(i % 4):
            w[r.randrange(60)] = word()
        a, z = sorted((r.randrange(25), r.randrange(35, 60)))
        texts.append(" ".join([word() for _ in range(r.randrange(20))] + w[a:z] + [word() for _ in range(r.randrange(20))]))
    got = substrings.remove_repeats(spark.createDataFrame([(i, t, 1, "x", "y") for i, t in enumerate(texts)], "doc_id long, text string, k int, s string, fp string"))
    assert [(r.n_removed, r.n_spans) for r in sorted(got.collect())] == covered(texts)


def test_suffix_order_survives_colliding_hashes():
    r = np.random.default_rng(5)
    rows = r.integers(0, 3, (400, 9)).astype(np.uint64)
    size = np.repeat([1, 99, 300], [1, 99, 300])
    start = np.repeat([0, 1, 100], [1, 99, 300])
    bad = np.uint64(0)  # forgets all but the last byte
    with pytest.raises(ArithmeticError):
        substrings.suffix_order(rows, start, size, (bad,))
    order, common = substrings.suffix_order(rows, start, size, (bad, *substrings.BASES))
    for a, b in ((0, 1), (1, 100), (100, 400)):
        got = [tuple(rows[i]) for i in order[a:b]]
        assert sorted(order[a:b]) == list(range(a, b)) and got == sorted(map(tuple, rows[a:b])) and common[a] == -1
        for k in range(a + 1, b):
            x, y = rows[order[k - 1]], rows[order[k]]
            assert common[k] == next((j for j in range(9) if x[j] != y[j]), 9)


def test_repeats_with_a_null_id(spark):
    t = "some words that are long enough to hold a window of one hundred bytes and then a few more bytes to be sure of it"
    got = {r.doc_id: r.n_removed for r in substrings.remove_repeats(spark.createDataFrame([(None, t), (2**60 + 1, t), (5, None)], "doc_id long, text string")).collect()}
    assert got == {None: 0, 2**60 + 1: len(t), 5: 0}


def test_mixing_sends_numbers_not_texts(spark, monkeypatch):
    d = rows(spark, odd_texts()).union(rows(spark, odd_texts()).where("doc_id < 9"))
    got = mixing.stage_mix(spark, d, "")
    plan = got._jdf.queryExecution().sparkPlan().toString()
    assert "BroadcastHashJoin" in plan and "SortMergeJoin" not in plan
    monkeypatch.setattr(common, "SENT", 0)
    more = mixing.stage_mix(spark, d, "")
    assert "SortMergeJoin" in more._jdf.queryExecution().sparkPlan().toString()
    assert got.count() > 0 and sorted(map(str, got.collect())) == sorted(map(str, more.collect()))


def test_tasks_give_their_memory_back(monkeypatch):
    import weakref

    seen = []

    class Held:
        pass

    def run(parts):
        held = Held()
        seen.append(weakref.ref(held))
        for p in parts:
            yield p + 1

    monkeypatch.setattr(common, "give_back", lambda: seen.append(seen[0]() is None))
    assert list(common.lean(run)(iter([1, 2]))) == [2, 3] and seen[1:] == [True]
    monkeypatch.undo()
    common.give_back()
