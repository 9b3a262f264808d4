"""Each operator against brute force or an exact twin, on texts with nulls, empties, repeats, ties, clashing columns and a long one."""

import hashlib
import random

import numpy as np
import pytest
from pyspark.sql import functions as F

pytest.importorskip("panelgroup.llm")

from panelgroup.llm import bpe, decontaminate, katz, langid, line_dedup, quality_crf, quality_rules, secret_scan, simhash, suffix_dedup  # noqa: E402
from panelgroup.llm.components import components  # noqa: E402

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, fp long, key string, spans string, near string, bucket int"


def made(spark, rows, parts=3):
    full = [(d, t, ("en", "fr")[i % 2] if i % 5 else None, None, len(t) if t is not None else None, 1, "k", "s", "n", 2) for i, (d, t) in enumerate(rows)]
    return spark.createDataFrame(full, SCHEMA).repartition(parts)


def texts(seed=1, n=60):
    rng = random.Random(seed)
    words = ["the", "of", "and", "Les", "des", "été", "Über", "x1", "ring", "blue", "small", "plate"]
    passage = " ".join(rng.choice(words) for _ in range(40))
    rows = []
    for i in range(n):
        lines = [" ".join(rng.choice(words) for _ in range(rng.randint(1, 25))) + rng.choice(".!,|") for _ in range(rng.randint(0, 6))]
        if i % 4 == 0:
            lines.insert(0, passage)
        rows.append((i, "\n".join(lines)))
    return rows + [(n, rows[3][1]), (n + 1, rows[3][1]), (n + 2, None), (n + 3, ""), (n + 4, " \n\t "), (None, rows[4][1]), (7, rows[7][1]), (n + 5, (passage + "\n") * 300)]


@pytest.fixture(scope="module")
def rows():
    return texts()


@pytest.fixture(scope="module")
def docs(spark, rows):
    return made(spark, rows)


@pytest.fixture(scope="module")
def none(spark):
    return spark.createDataFrame([], SCHEMA)


def test_empty_tables(spark, none):
    items = spark.createDataFrame([], "item_id long, text string")
    assert decontaminate.find_contamination(none, items).count() == 0
    assert decontaminate.decontaminate(none, items).count() == 0
    languages, model = langid.train(none)
    assert languages == [] and langid.predict(none, languages, model).count() == 0 and langid.keep_identified(none, languages, model).count() == 0
    assert quality_rules.assess(none).count() == 0
    m = quality_crf.train(none, spark.createDataFrame([], "doc_id long, quality int"))
    assert m.prior == 0.5 and quality_crf.score(none, m).count() == 0
    assert simhash.near_duplicates(none).count() == 0 and simhash.keep_first(none).count() == 0
    assert suffix_dedup.remove_repeats(none).count() == 0
    assert line_dedup.report(none).count() == 0 and line_dedup.remove_repeated_lines(none).count() == 0
    v = secret_scan.versions_of(none)
    assert secret_scan.report(v, secret_scan.new_entries(v)).count() == 0
    assert katz.score_documents(none).count() == 0


def windows_brute(text, items, n=10):
    words = decontaminate.words_of(text.encode() if text else None)
    hit, names = set(), set()
    for name, t in items:
        ws = decontaminate.words_of(t.encode())
        m = min(n, len(ws))
        for j in range(len(ws) - m + 1 if ws else 0):
            for i in range(len(words) - m + 1):
                if words[i : i + m] == ws[j : j + m]:
                    hit |= set(range(i, i + m))
                    names.add(str(name))
    return len(words), len(hit), sorted(names)


@pytest.mark.parametrize("shard_words", [2_000_000, 60])
def test_decontamination(spark, docs, rows, shard_words):
    passage = rows[0][1].split("\n")[0].split()
    items = [(i, " ".join(passage[i : i + k])) for i, k in ((0, 15), (3, 12), (5, 3), (20, 1), (30, 10))] + [(9, ""), (10, "the of and Les"), (11, "éTÉ über")]
    table = spark.createDataFrame([*items, (12, None)], "item_id long, text string")
    got = sorted((r["doc_id"] if r["doc_id"] is not None else -1, r["n_words"], sum(s["b"] - s["a"] for s in r["spans"]), sorted(r["items"])) for r in decontaminate.find_contamination(docs, table, shard_words=shard_words).collect())
    assert got == sorted((d if d is not None else -1, *windows_brute(t, items)) for d, t in rows)
    clean = decontaminate.decontaminate(docs, table.where("item_id < 2"), max_coverage=2.0)
    assert clean.columns == docs.columns
    assert decontaminate.find_contamination(clean, table.where("item_id < 2")).where("size(spans) > 0").count() == 0
    left_alone = {r["doc_id"] for r in decontaminate.find_contamination(docs, table.where("item_id < 2")).where("size(spans) = 0").collect()}
    before, after = {r["doc_id"]: r["text"] for r in docs.collect()}, {r["doc_id"]: r["text"] for r in clean.collect()}
    assert all(before[d] == after[d] for d in left_alone)


def test_language_mixture(spark):
    rng = random.Random(2)
    make = lambda ws, k: " ".join(rng.choice(ws) for _ in range(k))
    a, b = ["the", "thing", "with", "rather"], ["les", "être", "année", "çà"]
    rows = [(i, make(a if i % 2 else b, 60), "en" if i % 2 else "fr") for i in range(40)]
    languages, model = langid.train(spark.createDataFrame(rows, "doc_id long, text string, lang string"))
    assert languages == ["en", "fr"]
    test = spark.createDataFrame([(1, make(a, 30)), (2, make(b, 30)), (3, make(a, 40) + " " + make(b, 40)), (4, None), (5, "12 !!"), (6, "")], "doc_id long, text string")
    got = {r["doc_id"]: r for r in langid.predict(test, languages, model).collect()}
    assert got[1]["lang_pred"] == "en" and got[2]["lang_pred"] == "fr" and got[1]["score"] > 0.95 and len(got[1]["mixture"]) == 1
    assert len(got[3]["mixture"]) == 2 and 0.3 < got[3]["score"] < 0.7
    assert all(got[i]["lang_pred"] == "und" and got[i]["score"] == 0 for i in (4, 5, 6))


def test_chunks_encode_as_the_library_does():
    from panelgroup import _tokenizer_assets

    coder = bpe.ChunkCoder(_tokenizer_assets.path("word_bpe_49k.json"), memory=6400)
    rng = random.Random(3)
    signs = [" ", "\n", "\t", "\x0b", "\x1c", "\x85", " ", "a", "B", "é", "Σ", "İ", "<|endoftext|>", "<|startoftext|>", "'s", "'", "1", "日本", "!", "..", "ß", "​", "🙂", "가", "\x7f", "xyz"]
    some = ["".join(rng.choice(signs) for _ in range(rng.randint(0, 260))) for _ in range(400)]
    some += ["".join(rng.choice(signs[7:]) for _ in range(3000)), "e" * 9000, "", "e\u0301" * 200, ("e " + "\u0301") * 200]
    for at in range(0, len(some), 7):
        for t, ids in zip(some[at : at + 7], coder.encode([x.encode() for x in some[at : at + 7]]), strict=True):
            wanted, decoded = coder.whole(t)
            assert coder.written(ids) == (" ".join(map(str, wanted)), decoded)
    assert coder.repaired and coder.encoded
    same = " ".join(rng.choice(["shared", "passage", "of", "words", "été"]) + str(i) for i in range(400)).encode()
    coder = bpe.ChunkCoder(_tokenizer_assets.path("word_bpe_49k.json"))
    coder.encode([b"one " + same])
    before = coder.encoded
    coder.encode([b"another start " + same])
    assert coder.encoded - before < before / 3 and coder.reused > before / 2  # only the chunks at its start are new
    assert b"".join(same[a:b] for a, b in zip([0, *bpe.cut_points(same)], bpe.cut_points(same), strict=False)) == same


def test_bpe_documents(docs, rows):
    from panelgroup import _tokenizer_assets
    from tokenizers import Tokenizer

    path = _tokenizer_assets.path("word_bpe_49k.json")
    t = Tokenizer.from_file(path)
    for r in bpe.encode_documents(docs, path, with_ids=True, with_decoded=True).collect():
        own = next(x for d, x in rows if d == r["doc_id"]) or ""
        ids = t.encode(own, add_special_tokens=False).ids
        assert r["ids"] == ids and r["n_tokens"] == len(ids) and r["decoded"] == t.decode(ids, skip_special_tokens=False)
        assert r["ids_sha256"] == hashlib.sha256(" ".join(map(str, ids)).encode()).hexdigest()


def test_quality_rules(docs, rows):
    got = {r["doc_id"]: r for r in quality_rules.assess(docs, with_text=True).collect()}
    for d, t in rows:
        r, words = got[d], (t or "").encode().split()
        windows = [tuple(words[i : i + 8]) for i in range(len(words) - 7)]
        hit = {i + j for i, w in enumerate(windows) if windows.count(w) > 1 for j in range(8)} if len(windows) < 500 else set(range(len(words)))
        assert r["n_words"] == len(words) and r["n_repeat_words"] == len(hit) and r["word_chars"] == sum(len(w.decode()) for w in words)
        assert r["base_failed"] == (len(words) < 20 or 100 * len(hit) > 30 * len(words))
        assert not (r["base_failed"] and r["kept"])
    assert all(r["n_symbols"] == sum(c in "#*$%&|<>" for c in t or "") for t, r in ((t, got[d]) for d, t in rows))
    for d, t in rows:
        lines = [x for x in (t or "").split("\n") if x.split()]
        assert got[d]["n_dup_lines"] == len(lines) - len(set(lines))
        left = [x for x in (t or "").split("\n") if not x.split() or quality_rules.line_fails(x.encode(), x.encode().split()) is None]
        assert got[d]["clean_text"] == "\n".join(left)
        lost = got[d]["word_chars"] - sum(len(w) for x in left for w in x.encode().decode().split())
        assert got[d]["kept"] == (not got[d]["base_failed"] and lost <= 0.3 * got[d]["word_chars"])


@pytest.mark.parametrize(("line", "rule"), [
    ("Home | About | Contact | More", "navigation"), ("Start » Produkte » Neu » Mehr", "navigation"),
    ("This page uses cookies.", "boilerplate"), ("TOUS DROITS RÉSERVÉS", "boilerplate"), ("Datenschutzerklärung und mehr.", "boilerplate"), ("Política de privacidad", "boilerplate"),
    ("see https://a.example/b www.c.example d@e.example", "links"), ("$$ ** %% ## x", "symbols"), ("2020-01-01 12:00:00 3.14159265", "digits"),
    ("if (a) { b } else { c }", "code"), ("return total;", "code"), ("NOW THE BIG SALE IS ON FOR ALL OF YOU!", "shouting"),
    ("a b a b a b a b a b a b.", "repeats"), ("and then they went to the...", "cut"), ("one two three four five six", "punctuation"),
    ("This is a plain sentence, with a comma and an end.", None), ("Ein ganz normaler Satz; er endet hier.", None), ("Short heading", None), ("Paid 12.50 in 2020.", None),
])
def test_line_rules(line, rule):
    assert quality_rules.line_fails(line.encode(), line.encode().split()) == rule


def test_crf_separates_and_is_normalised(spark):
    rng = random.Random(4)
    good = lambda: "\n".join(" ".join(rng.choice(["the", "thing", "was", "there"]) for _ in range(12)) + "." for _ in range(4))
    bad = lambda: "\n".join(" | ".join(rng.choice(["Home", "Shop"]) for _ in range(12)) for _ in range(4))
    rows = [(i, good() if i % 2 else bad(), i % 2) for i in range(60)]
    df = spark.createDataFrame(rows, "doc_id long, text string, q int")
    model = quality_crf.train(df, df.select("doc_id", F.col("q").alias("quality")))
    got = {r["doc_id"]: r["score"] for r in quality_crf.score(df, model).collect()}
    assert all((got[i] > 0.7) == bool(q) for i, _, q in rows)
    field, starts = np.array([0.3, -1.0, 2.0, 0.5, -0.2]), np.array([0, 3])
    p, equal, norm = quality_crf.marginals(field, starts, 0.7)
    import itertools

    for s, e, k in ((0, 3, 0), (3, 5, 1)):
        w = {y: np.exp(sum(field[s + i] * v for i, v in enumerate(y)) + 0.7 * sum(a == b for a, b in zip(y, y[1:]))) for y in itertools.product((0, 1), repeat=e - s)}
        z = sum(w.values())
        assert norm[k] == pytest.approx(np.log(z))
        for i in range(e - s):
            assert p[s + i] == pytest.approx(sum(v for y, v in w.items() if y[i]) / z)
        assert equal[s] == pytest.approx(sum(v for y, v in w.items() if y[0] == y[1]) / z)


def katz_brute(rows, cutoff=0):
    """Scores of all rows by the textbook formulas, learned from those with an id whose fold isn't 1: (id, n_tokens, n_known, N, base, score)."""
    from collections import Counter
    from math import log10
    from zlib import crc32

    words_of = lambda t: [*katz.tokens(t.encode() if t else None), "</s>"]
    c1, c2 = Counter(), Counter()
    for d, t in rows:
        if d is not None and crc32(str(d).encode()) % 5 != 1:
            own = words_of(t)
            c1.update(own)
            c2.update(zip(["<s>", *own], own, strict=False))
    total, size = sum(c1.values()), len(c1)
    d1, d2 = ([1.0, *katz.discounts(Counter(c.values()))] for c in (c1, c2))
    cut = lambda c, d: c * (d[c] if c <= katz.KATZ_K else 1.0)
    n = Counter(c1.values())
    used = sum(cut(c, d1) for c in c1.values()) / total
    scale = min(1.0, total / (total + 1) / used)
    unseen = max(1.0, n[1] * (n[1] - 1) / (2 * (n[2] + 1)))
    q = {w: cut(c, d1) / total * scale for w, c in c1.items()}
    unknown = (1 - used * scale) / unseen
    count = Counter()
    for (a, _), c in c2.items():
        count[a] += c
    seen = {pair: cut(c, d2) / count[pair[0]] for pair, c in c2.items() if c > cutoff}
    p_seen, q_seen = Counter(), Counter()
    for (a, b), p in seen.items():
        p_seen[a] += p
        q_seen[a] += q[b]
    alpha = {}
    for a in count:
        most = 1 - 0.5 / (count[a] + 0.5)
        shrink = min(1.0, most / p_seen[a]) if p_seen[a] else 1.0
        for pair in [x for x in seen if x[0] == a]:
            seen[pair] *= shrink
        alpha[a] = (1 - p_seen[a] * shrink) / (1 - q_seen[a])
        assert sum(p for x, p in seen.items() if x[0] == a) + alpha[a] * (unknown * unseen + sum(v for w, v in q.items() if (a, w) not in seen)) == pytest.approx(1)
    out = []
    for d, t in rows:
        own = words_of(t)
        score = sum(log10(seen[a, b]) if (a, b) in seen else log10(alpha.get(a, 1.0) * q.get(b, unknown)) for a, b in zip(["<s>", *own], own, strict=False))
        out.append((d, len(own), sum(w in c1 for w in own), total, sum(log10((c1[w] + 0.5) / (total + 0.5 * (size + 1))) for w in own), score))
    return sorted(out, key=str), seen, alpha


@pytest.mark.parametrize("cutoff", [0, 1])
def test_katz_against_brute_force(docs, rows, cutoff, monkeypatch):
    extra = [(200 + i, f"rare{i % 9} plate seldom{i} the w{i} w{i % 2} x") for i in range(30)]
    some = docs.unionByName(made(docs.sparkSession, extra))
    monkeypatch.setattr(katz, "HOT_SHARE", 1 / 20)  # some words are hot, some aren't
    got = sorted(((r["doc_id"], r["n_tokens"], r["n_known"], r["train_tokens"], r["base_score"], r["score"]) for r in katz.score_documents(some, cutoff=cutoff).collect()), key=lambda x: str(x[:4]))
    wanted, _, _ = katz_brute(rows + extra, cutoff)
    wanted.sort(key=lambda x: str(x[:4]))
    assert [x[:4] for x in got] == [x[:4] for x in wanted]
    for x, y in zip(got, wanted, strict=True):
        assert x[4:] == pytest.approx(y[4:], rel=1e-9)


def test_katz_table_is_the_model(spark, docs, rows):
    some = [(d, t) for d, t in rows if d is not None]
    learned = made(spark, some).select("text")
    for cutoff in (0, 1):
        model = katz.train(learned, 1000, cutoff)
        table = katz.probabilities(learned, model).collect()
        coder, words = katz.Coder(), {}
        for _, t in some:
            for i in coder.codes(katz.tokens(t.encode() if t else None)):
                w = int(np.uint64(coder.hashes[i]).view(np.int64))
                words[w] = words.get(w, 0) + 1
        seen, alpha = {}, {}
        for r in table:
            if r["word"] is None:
                alpha[r["context"]] = r["p"]
            else:
                seen.setdefault(r["context"], {})[r["word"]] = r["p"]
        q = {w: float(model.words.probability(np.array([c]))[0]) for w, c in words.items()} | {1: float(model.words.probability(np.array([len(some)]))[0])}
        mass = model.words.unknown * model.words.unseen
        assert sum(q.values()) + mass == pytest.approx(1)
        assert set(alpha) == {*words, 2}
        for a, weight in alpha.items():
            own = seen.get(a, {})
            assert sum(own.values()) + weight * (mass + sum(x for w, x in q.items() if w not in own)) == pytest.approx(1)


def test_katz_prefers_known_text(spark, rows):
    rng = random.Random(3)
    usual = [(d, t) for d, t in rows if t and d is not None and len(t.split()) > 10]
    model = katz.train(made(spark, usual[::2]).select("text"), 1000)
    strange = [(1000 + i, " ".join("".join(rng.choice("bcdfgklm") for _ in range(7)) for _ in range(40))) for i in range(4)]
    marked = made(spark, usual + strange).select("doc_id", "text", F.col("doc_id").isin([d for d, _ in usual[::2]]).alias("learned"))
    rate = {r["doc_id"]: r["score"] / r["n_tokens"] for r in katz.evaluate(marked, model).collect()}
    assert max(rate[d] for d, _ in strange) < min(x for d, x in rate.items() if d < 1000)


def test_katz_rows(spark, docs, rows):
    got = katz.score_documents(docs).collect()
    assert len(got) == len(rows) and sorted(r["n_tokens"] for r in got) == sorted(len((t or "").split()) + 1 for _, t in rows)
    assert all(np.isfinite(r["score"]) for r in got)
    named = docs.withColumn("doc_id", F.concat(F.lit("d"), "doc_id"))
    assert {r["doc_id"] for r in katz.score_documents(named).collect()} == {None if d is None else f"d{d}" for d, _ in rows}
    unlearned = spark.createDataFrame([(None, "a b")], "doc_id long, text string")
    assert [tuple(r) for r in katz.score_documents(unlearned).collect()] == [(None, False, 3, 0, 0, 0.0, 0.0)]


def test_suffix_dedup(spark, docs, rows):
    def brute(rows):
        first = {}
        key = lambda d: suffix_dedup.NO_ID if d is None else d
        for d, t in rows:
            b = (t or "").encode()
            for i in range(len(b) - 49):
                w = b[i : i + 50]
                first[w] = min(first.get(w, 1 << 64), key(d))
        out = []
        for d, t in rows:
            b = (t or "").encode()
            gone = bytearray(len(b))
            for i in range(len(b) - 49):
                if first[b[i : i + 50]] < key(d):
                    gone[i : i + 50] = b"\1" * 50
            kept = bytes(x for x, g in zip(b, gone) if not g)
            out.append((d, len(b), sum(gone), sum(1 for i, g in enumerate(gone) if g and not (i and gone[i - 1])), hashlib.sha256(kept).hexdigest()))
        return sorted(out, key=str)

    assert sorted(map(tuple, suffix_dedup.remove_repeats(docs).collect()), key=str) == brute(rows)
    ties = [(1, "a" * 500), (2, "a" * 300 + "b"), (3, "a" * 49), (4, "ab" * 60), (5, "ba" * 60)]
    assert sorted(map(tuple, suffix_dedup.remove_repeats(made(spark, ties)).collect()), key=str) == brute(ties)


def test_multikey_order():
    rng = random.Random(2)
    keys = [bytes(rng.choice(b"ab") for _ in range(16)) for _ in range(300)] + [b"a" * 16] * 5
    words = [np.array([int.from_bytes(k[i : i + 8], "big") for k in keys], np.uint64) for i in (0, 8)]
    order, new = suffix_dedup.multikey_order(words)
    got = [keys[i] for i in order]
    assert got == sorted(keys) and new.tolist() == [i == 0 or got[i] != got[i - 1] for i in range(len(got))]
    assert suffix_dedup.multikey_order([np.zeros(0, np.uint64)])[0].size == 0


def test_boundaries_are_compared(spark):
    edge = lambda a, b: bytearray(a * 20 + b * 20)
    suffix_dedup.compare_boundaries(spark.createDataFrame([(0, edge(b"a", b"c")), (1, edge(b"d", b"e"))], "kind int, payload binary"))
    with pytest.raises(AssertionError):
        suffix_dedup.compare_boundaries(spark.createDataFrame([(0, edge(b"a", b"c")), (1, edge(b"c", b"e"))], "kind int, payload binary"))


def test_secret_spans(spark):
    cases = {1: "éé password = 'abcDEF123' x token=token: abcdefgh", 2: "AKIA" + "A" * 16 + " " + "f" * 24 + "g" + "0" * 23, 3: None, 4: "", 5: 'API_KEY": "zzzzzz" sk_live_' + "q" * 30, 6: "🙂 secret:abcde secret:abcdef"}
    versions = secret_scan.versions_of(made(spark, [*cases.items(), (7, cases[1])]))
    entries = secret_scan.new_entries(versions)
    got = {r["path"]: r["s"] for r in secret_scan.report(versions, entries).select("path", secret_scan.written(F.col("spans")).alias("s")).collect()}
    import re

    for d, t in [*cases.items(), (7, cases[1])]:
        t = t or ""
        want = []
        for k, (kind, pattern, group, least) in enumerate(secret_scan.RULES):
            want += [(m.start(), k, f"{kind}:{m.start()}:{m.end()}") for m in re.finditer(pattern.replace(r"\x20", " "), t) if len(m[group]) >= least]
        assert got[d] == ",".join(x for *_, x in sorted(want))
    again = secret_scan.new_entries(versions, entries)
    assert again.count() == 0
    assert "[secret]" in secret_scan.redact(made(spark, [(1, cases[1])]), secret_scan.report(versions, entries).withColumnRenamed("path", "doc_id")).first()["text"]


def test_simhash_components(spark, docs, rows):
    import xxhash

    def fp(t):
        ws = (t or "").encode().translate(simhash.LOWER_TABLE).split()
        h = [xxhash.xxh64_intdigest(b" ".join(ws[i : i + 3]), 42) for i in range(len(ws) - 2)] if len(ws) > 3 else [xxhash.xxh64_intdigest(b" ".join(ws), 42)] if ws else []
        return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))

    marks = [(d, fp(t)) for d, t in rows]
    name = {}
    for i, (_, x) in enumerate(marks):
        todo, seen = [i], {i}
        while todo:
            a = todo.pop()
            for j, (_, y) in enumerate(marks):
                if j not in seen and bin(marks[a][1] ^ y).count("1") <= 3:
                    seen.add(j)
                    todo.append(j)
        name[i] = min((marks[j][0] for j in seen if marks[j][0] is not None), default=None)
    want = sorted(((d, f"{x:016x}", name[i]) for i, (d, x) in enumerate(marks)), key=str)
    got = sorted(((r["doc_id"], f"{r['fp'] & (1 << 64) - 1:016x}", r["component_id"]) for r in simhash.near_duplicates(docs).collect()), key=str)
    assert got == want


def test_forest_finds_all_links():
    rng = np.random.default_rng(5)
    base = rng.integers(0, 1 << 63, 40, dtype=np.uint64)
    fp = np.unique(np.concatenate([base, base ^ (np.uint64(1) << rng.integers(0, 64, 40).astype(np.uint64)), base ^ np.uint64(7), base ^ np.uint64(15)]))
    near = np.bitwise_count(fp[:, None] ^ fp[None]) <= 3
    label = np.arange(len(fp))
    for _ in range(len(fp)):
        new = np.where(near, label[None], len(fp)).min(1)
        if (new == label).all():
            break
        label = new
    parent = list(range(len(fp)))

    def root(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for a, b in simhash.forest(fp):
        parent[root(a)] = root(b)
    assert all((root(i) == root(j)) == (label[i] == label[j]) for i in range(len(fp)) for j in range(i))
    keys = simhash.group_keys(fp)
    assert all((keys[i] == keys[j]).any() for i, j in zip(*np.nonzero(near), strict=True))


def test_similar_documents(spark):
    """Texts that share 0.8 of their five-word shingles are linked, texts that share under 0.7 aren't; no links to clean ones."""
    rng = random.Random(12)
    words = [f"w{i}" for i in range(3000)]
    rows, family = [], {}
    for i in range(60):
        base = [rng.choice(words) for _ in range(rng.choice([6, 12, 60, 200, 900]))]
        rows.append((10 * i, " ".join(base)))
        for k in range(1, 4):
            copy = list(base)
            for _ in range(rng.randint(0, max(1, len(base) // 20))):
                copy[rng.randrange(len(copy))] = rng.choice(words)
            rows.append((10 * i + k, " ".join(copy).upper() if k == 2 else " ".join(copy)))
    rows += [(9000, None), (9001, ""), (9002, "one"), (9003, "One"), (None, rows[0][1]), (0, rows[0][1])]
    sets = {d: set(simhash.shingles(t.encode() if t else None, 5).tolist()) for d, t in rows if d is not None}
    share = lambda a, b: len(sets[a] & sets[b]) / max(1, len(sets[a] | sets[b]))
    got = {r["doc_id"]: r["component_id"] for r in simhash.similar_documents(made(spark, rows)).collect()}
    assert set(got) == {d for d, _ in rows}
    ids = [d for d, _ in rows[:240]]
    near = [(a, b) for a in ids for b in ids if a < b and share(a, b) >= 0.8]
    caught = [got[a] == got[b] for a, b in near]
    sure = [got[a] == got[b] for a, b in near if share(a, b) >= 0.87]
    assert len(near) > 60 and all(sure) and np.mean(caught) > 0.93
    for a in ids:
        group = [b for b in ids if b != a and got[b] == got[a]]
        assert not group or max(share(a, b) for b in group) > 0.7
    assert got[9000] == got[9001] == 9000 and got[9002] == got[9003] == 9002 and got[None] == 0
    kept = sorted((r["doc_id"] is None, r["doc_id"]) for r in simhash.keep_first(made(spark, rows)).select("doc_id").collect())
    assert kept == sorted([(False, c) for c in set(got.values()) - {0}] + [(False, 0)] * 2 + [(True, None)])


def test_large_groups_meet_in_cells(spark):
    """Cut into cells or not, groups have the same components."""
    rng = np.random.default_rng(21)
    centre = rng.integers(0, 1 << 63, 12, dtype=np.uint64)
    fp = {int(c) for c in centre}
    for c in centre.tolist():
        for _ in range(25):
            for bit in rng.integers(0, 64, rng.integers(1, 6)).tolist():
                c ^= 1 << bit
            fp.add(c)
    table = spark.createDataFrame([(int(np.uint64(x).view(np.int64)),) for x in fp], "fp long")
    got = [{r["node"]: r["component"] for r in components(simhash.fingerprint_links(table, most).distinct()).collect()} for most in (2048, 2)]
    assert got[0] == got[1] and len(set(got[0].values())) > 1


def test_language_shares_against_a_loop():
    """EM and the choice of languages, one text at a time by plain loops."""
    rng = np.random.default_rng(5)
    model = rng.random((langid.BUCKETS, 4)).astype(np.float32) ** 4 + 1e-4
    model /= model.sum(0)
    texts_ = ["the quick brown fox " * 3, "", "ab", "Der schnelle Fuchs und the dog", "x"]

    def em(p, c, pi, rounds):
        for _ in range(rounds):
            mix = p * pi
            pi = (mix * (c / mix.sum(1))[:, None]).sum(0) / c.sum()
        return pi, float((c * np.log((p * pi).sum(1))).sum())

    for text, got in zip(texts_, langid.infer([t.encode() for t in texts_], model), strict=True):
        grams, c = langid.distinct(langid.trigrams(text.encode()))
        if not len(grams):
            assert not got.any()
            continue
        p, c = model[grams].astype(float), c.astype(float)
        pi, value = em(p, c, np.full(4, 0.25), 8)
        active = np.ones(4, bool)
        while active.sum() > 1:
            drop = int(np.where(active, pi, np.inf).argmin())
            trial = np.maximum(np.where(np.arange(4) == drop, 0, pi), 1e-6) * active
            trial[drop] = 0
            new, val = em(p, c, trial / trial.sum(), 3)
            if val < value - 0.5 * np.log(c.sum() + 1):
                break
            active[drop], pi, value = False, new, val
        assert got == pytest.approx(np.where(active, pi, 0) / np.where(active, pi, 0).sum())


def test_components(spark):
    chain = spark.createDataFrame([(i, i + 1) for i in range(40)] + [(100, 101), (101, 102), (5, 5)], "a long, b long")
    got = {r["node"]: r["component"] for r in components(chain).collect()}
    assert got == {**dict.fromkeys(range(41), 0), 100: 100, 101: 100, 102: 100}


def levenshtein(a, b):
    row = list(range(len(b) + 1))
    for i, x in enumerate(a, 1):
        new = [i]
        for j, y in enumerate(b, 1):
            new.append(min(row[j] + 1, new[-1] + 1, row[j - 1] + (x != y)))
        row = new
    return row[-1]


def test_banded_distance():
    rng = random.Random(6)
    for _ in range(2000):
        a, b = ("".join(rng.choice("abé") for _ in range(rng.randint(0, 9))) for _ in range(2))
        assert all(line_dedup.edit_distance(a, b, m) == min(m + 1, levenshtein(a, b)) for m in (1, 2, 3))


def test_near_lines_share_a_key(monkeypatch):
    """The indexed line and the probing line of every pair within the threshold have a key in common, and so has what such a key leaves open."""
    monkeypatch.setattr(line_dedup, "NEAR_CHARS", 4)
    rng = random.Random(9)
    near = 0
    for _ in range(4000):
        a = "".join(rng.choice("abé") for _ in range(rng.randint(4, 16)))
        b = list(a)
        for _ in range(rng.randint(1, 3)):
            p = rng.randrange(len(b) + 1)
            b[p : p + rng.randint(0, 1)] = rng.choice(["x", "", "a", "ab"])
        b = "".join(b)
        short, long = sorted((a, b), key=len)
        k = line_dedup.allowed(len(short), 3)
        if k and levenshtein(a, b) <= k:
            near += 1
            x, y = line_dedup.keys_of(short, 3), line_dedup.keys_of(long, 3)
            assert any(own[0] and key in y for key, own in x.items())
            rows = [(key in x and x[key][0], n, t, line_dedup.opened(t, keys[key])[0]) for key in x.keys() & y.keys() if x[key][0] for n, t, keys in ((b"s", short, x), (b"l", long, y))]
            assert rows and line_dedup.group_links([(True, b"s", short, ""), (True, b"l", long, "")], 0, 0, 3) == {(b"l", b"s")}
    assert near > 1000


@pytest.mark.parametrize(("group_most", "threshold", "few"), [(4096, 1, 6), (3, 2, 6), (4096, 3, 2)])
def test_line_dedup(spark, group_most, threshold, few, monkeypatch):
    monkeypatch.setattr(line_dedup, "FEW", few)
    monkeypatch.setattr(line_dedup, "HOT_SHARE", 1 / 30)
    rng = random.Random(7)
    base = ["".join(rng.choice("abcdefgh é") for _ in range(rng.randint(18, 50 if threshold < 3 else 70))) for _ in range(15)]

    def changed(s):
        s = list(s)
        for _ in range(rng.choice([0, 0, 1, 1, 2, 3])):
            p = rng.randrange(len(s))
            s[p : p + rng.randint(0, 1)] = rng.choice(["x", "", "é"])
        return "".join(s)

    rows = [(i, "\n".join(changed(rng.choice(base)) if rng.random() < 0.8 else rng.choice(["", " ", "short"]) for _ in range(rng.randint(0, 5)))) for i in range(50)] + [(None, base[0]), (60, None), (61, "")]
    occ = [(d, i, x.encode()) for d, t in rows for i, x in enumerate((t or "").split("\n")) if x.strip()]
    lines = sorted({x for *_, x in occ})
    parent = {x: x for x in lines}

    def root(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for i, a in enumerate(lines):
        for b in lines[:i]:
            x, y = a.decode(), b.decode()
            k = line_dedup.allowed(min(len(x), len(y)), threshold)
            if k and abs(len(x) - len(y)) <= k and levenshtein(x, y) <= k:
                parent[root(a)] = root(b)
    first, order = {}, lambda d, i: (d is None, d or 0, i)
    for d, i, x in occ:
        first[root(x)] = min(first.get(root(x), (True, 1 << 60, 0)), order(d, i))
    want = {d: [0, []] for d, _ in rows}
    for d, i, x in occ:
        want[d][0] += 1
        if order(d, i) != first[root(x)]:
            want[d][1].append(i)
    df = made(spark, rows)
    got = {r["doc_id"]: (r["n_lines"], r["removed"]) for r in line_dedup.report(df, threshold, group_most).collect()}
    assert got == {d: (n, ",".join(map(str, x))) for d, (n, x) in want.items()}
    kept = line_dedup.remove_repeated_lines(df, threshold, group_most)
    assert kept.columns == df.columns
    for r in kept.collect():
        gone = set(want[r["doc_id"]][1])
        own = next(t for d, t in rows if d == r["doc_id"])
        assert r["text"] == (own if not gone else "\n".join(x for i, x in enumerate(own.split("\n")) if i not in gone))


def test_keys_of_lines_move_once(spark):
    rng = random.Random(9)
    rows = [(rng.randrange(30) - 15, 2 * rng.randrange(-20, 20) | (rng.random() < 0.3)) for _ in range(300)] + [(99, 2 * i) for i in range(40)] + [(98, 2 * i | (i == 7)) for i in range(40)] + [(97, 4), (97, 4), (96, 9)]
    want = set()
    for key in {k for k, _ in rows}:
        own = {c for k, c in rows if k == key}
        want |= {(key, bool(c & 1), len(own), c & ~1) for c in own if len(own) > 1 and any(x & 1 for x in own)}
    before = spark.conf.get("spark.sql.execution.arrow.maxRecordsPerBatch")
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", "7")  # groups over several batches
    try:
        got = [tuple(r) for r in line_dedup.live_keys(spark.createDataFrame(rows, "key long, code long")).collect()]
    finally:
        spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", before)
    assert len(got) == len(set(got)) and set(got) == want and {k for k, *_ in got} >= {98} and not {k for k, *_ in got} & {96, 97, 99}
    docs = made(spark, [(1, "a line of more than twenty letters\nanother line of more than forty letters, say")])
    plan = line_dedup.live_keys(line_dedup.line_keys(docs, 2))._jdf.queryExecution().executedPlan().toString().split("== Initial Plan ==")[0]
    assert plan.count("Exchange hashpartitioning") == 1 and "Aggregate" not in plan and "Join" not in plan
    names = spark.createDataFrame([(bytearray(line_dedup.line_hash(x)),) for x in (b"x", b"some line")], "line binary").select("line", line_dedup._line_name("line").alias("name"))
    assert all(line_dedup.line_name(bytes(r["line"])) == r["name"] for r in names.collect())


def test_pipeline_stages(spark, tmp_path):
    """Each stage's decisions take effect on what its predecessor kept; clean documents pass."""
    import corpus_pipeline as cp

    rng = random.Random(8)
    words = [f"{a}{b}" for a in ("the", "and", "for", "ring", "plate") for b in ("s", "ly", "er", "ing", "tion", "ed")]
    sentence = lambda k: " ".join(rng.choice(words) for _ in range(k)) + "."
    clean = [(i, "\n".join(sentence(30) for _ in range(3))) for i in range(30)]
    item = sentence(14)
    near = "Newly " + clean[3][1].replace("\n", " ")  # one long line, no copy of any line
    rows = [*clean, (40, clean[2][1]), (41, "123 456"), (42, sentence(40) + "\n" + item + "\n" + sentence(40)), (43, None), (44, near)]
    spark.createDataFrame([(d, t, "en", "s", len(t) if t else None) for d, t in rows], "doc_id long, text string, lang string, source string, n_chars long").write.parquet(str(tmp_path / "documents.parquet"))
    spark.createDataFrame([(1, item)], "item_id long, text string").write.parquet(str(tmp_path / "benchmark.parquet"))
    docs = spark.read.parquet(str(tmp_path / "documents.parquet"))
    names = docs.columns
    for k, (_, stage) in enumerate(cp.STAGES):
        docs = stage(spark, docs, str(tmp_path))
        if k < len(cp.STAGES) - 1:
            assert docs.columns == names
            kept = {r["doc_id"]: r["text"] for r in docs.collect()}
            assert all(kept.get(d) == t for d, t in clean)
            assert 41 not in kept and 43 not in kept and (k < 1 or 40 not in kept) and (44 in kept) == (k < 2)
            assert k < 3 or item not in kept[42]
    assert {r["doc_id"] for r in docs.collect()} == {*range(30), 42}


def test_unfinished_components_are_an_error(spark):
    path = spark.createDataFrame([(i, i + 1) for i in range(40)], "a long, b long")
    with pytest.raises(RuntimeError):
        components(path, max_rounds=1)
    assert {r["component"] for r in components(path).collect()} == {0}


def test_pipeline_on_odd_tables(spark, none, tmp_path):
    """Empty tables, and repeated and null ids with repeated texts, columns of other names beside them."""
    import corpus_pipeline as cp

    spark.createDataFrame([], "item_id long, text string").write.parquet(str(tmp_path / "benchmark.parquet"))
    text = "\n".join(f"the quick brown fox number {w} jumps over the lazy dog." for w in ("one", "seven", "thirteen"))
    odd = made(spark, [(1, text), (1, text), (None, text), (2, None), (3, ""), (4, "a\nb " * 30)])
    for docs in (none, odd):
        names = docs.columns
        for k, (_, stage) in enumerate(cp.STAGES):
            docs = stage(spark, docs, str(tmp_path))
            if k < len(cp.STAGES) - 1:
                assert docs.columns == names
        # rows of one id are one document; the null id comes last, so its lines are the copies
        assert sorted(r["doc_id"] for r in docs.collect()) == ([] if docs.isEmpty() else [1, 1, 4])
