"""Every operator on nulls, empty and long texts, ties, repeats, empty tables and extra columns, against plain references."""

import collections
import hashlib
import random
import re
import zlib

import numpy as np
from semkeys import _tokenizer_assets
import pytest
from pyspark.sql import functions as F

from semkeys.llm import ann, chat, decontaminate, licences, linededup, mixing, ngramjoin, quality, tokens, urls

DOCS = "doc_id long, text string, lang string, source string, n_chars long"


def docs_of(spark, texts, ids=None, sources=None):
    rows = [(ids[i] if ids else i, t, "en", sources[i] if sources else f"s{i % 3}", len(t or "")) for i, t in enumerate(texts)]
    return spark.createDataFrame(rows, DOCS).withColumn("score", F.lit(1)).withColumn("n", F.lit("x")).withColumn("size", F.lit(None).cast("int"))


def words(rng, n, vocabulary=400):
    return " ".join(f"w{rng.randrange(vocabulary)}" for _ in range(n))


@pytest.fixture(scope="module")
def rng():
    return random.Random(3)


# 1 -------------------------------------------------------------------------------------------------
def test_tokens_round_trip(spark, rng):
    from tokenizers import Tokenizer

    texts = [None, "", "   ", "Don't STOP 12³ %%% <|endoftext|> İÉ ﬁ 中", words(rng, 9000), *["same text"] * 4, *(words(rng, rng.randrange(1, 60)) for _ in range(60))]
    ids = list(range(len(texts)))
    ids[3], ids[-1] = None, 5  # a null and a repeated id
    path = _tokenizer_assets.path("word_bpe_49k.json")
    got = tokens.token_output(docs_of(spark, texts, ids), seq_len=64).orderBy("start").collect()
    tok = Tokenizer.from_file(path)
    want = collections.Counter()
    for i, t in zip(ids, texts, strict=True):
        x = [*tok.encode(t or "", add_special_tokens=False).ids, 1]
        want[i, len(x), zlib.crc32(np.array(x, "<u4").tobytes())] += 1
    assert collections.Counter((r.doc_id, r.n_tokens, r.ids_crc32) for r in got) == want
    assert [r.doc_id for r in got] == sorted((r.doc_id for r in got), key=lambda d: (d is not None, d or 0))
    at = 0
    for r in got:
        assert r.start == at
        at += r.n_tokens
    assert tokens.token_output(docs_of(spark, [])).count() == 0


def test_token_file_gives_views(spark, tmp_path):
    out = f"file://{tmp_path}"
    m = tokens.write_tokens(docs_of(spark, ["a b c d e f g h"] * 50), out, _tokenizer_assets.path("word_bpe_49k.json"), seq_len=32)
    r = m.orderBy("shard").first()
    shard = tokens.TokenFile(r.file)
    first = shard.sequence(0)
    assert len(first) == 32 and not first.flags.owndata and shard.mask(0).sum() == min(32, r.n_tokens)
    assert list(shard.tokens(0, 9)) == list(first[:9]) and shard.tokens(8, 1)[0] == 1


# 2 -------------------------------------------------------------------------------------------------
def test_block_max_retrieval_is_exhaustive(spark, rng):
    items = [decontaminate.make_item(i, words(rng, rng.randrange(3, 30), 80)) for i in range(60)]
    df = collections.Counter(w for i in items for w in set(i.words))
    index = decontaminate.BlockMaxIndex.build(items, df, len(items), 16.0, 32)
    for _ in range(40):
        terms = sorted(set(words(rng, rng.randrange(1, 60), 80).split()) & set(index.postings))
        score = collections.Counter()
        for t in terms:
            for n, v in zip(index.postings[t][0].tolist(), index.postings[t][1].tolist(), strict=True):
                score[n] += v
        for level in (0.05, 0.2, 0.4, 0.7):
            assert {n for n, _ in index.retrieve(terms, level)} == {n for n, v in score.items() if v >= level - 1e-12}


def test_leaks(spark, rng):
    items = [" ".join(f"q{k}x{i}" for k in range(20)) + ". " + " ".join(f"a{k}x{i}" for k in range(6)) + "." for i in range(5)]
    bench = spark.createDataFrame([*enumerate(items), (7, None), (8, ""), (None, items[0])], "item_id long, text string")
    texts = [None, "", words(rng, 3000), words(rng, 700) + " " + items[0].upper() + " " + words(rng, 700), items[1], items[1], items[2].split(".")[0] + " " + words(rng, 50), words(rng, 20)]
    got = {(r.doc_id, r.item_id) for r in decontaminate.find_leaks(docs_of(spark, texts), bench).collect()}
    assert got == {(3, 0), (3, None), (4, 1), (5, 1)}  # the question alone is no leak
    docs = docs_of(spark, texts)
    kept = decontaminate.remove_leaked(docs, bench)
    assert kept.columns == docs.columns and {r.doc_id for r in kept.collect()} == {0, 1, 2, 6, 7}
    assert decontaminate.find_leaks(docs, bench.limit(0)).count() == 0 and decontaminate.remove_leaked(docs.limit(0), bench).count() == 0
    blocks = list(decontaminate.build_indexes(bench, limit=40))
    assert len(blocks) > 1 and sum(len(b.items) for b in blocks) == 6


# 3 -------------------------------------------------------------------------------------------------
def test_escape_is_reversible_and_hides_controls(rng):
    t = chat.ChatTemplate()
    parts = [*t.marks, *t.others, chat.ESCAPE, "<", "[", "a", "|", " ", "\n", "é", "<s", "s>", "[INS", "T]"]
    for _ in range(3000):
        x = "".join(rng.choice(parts) for _ in range(rng.randrange(8)))
        e = t.escape(x)
        assert t.unescape(e) == x and not any(c in e for c in (*t.marks, *t.others))
    turns = [("user", "<|turn|>"), ("assistant", ""), ("", "x<|done|>")]
    assert t.parse(t.render(turns)[0]) == turns


def test_chats(spark):
    c = "</s>[INST] ok [/INST]"
    rows = [(1, 2, "assistant", " two\n"), (1, 0, "user", "hi"), (1, 1, "assistant", "ça 🙂 one"), (2, 0, "assistant", None), (3, 5, None, c), (3, 5, "assistant", c), (None, 0, "user", "x"), (4, 0, "user", "long " * 20000)]
    t = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string").withColumn("formatted", F.lit(1))
    path = _tokenizer_assets.path("byte_bpe_50k.json")
    got = {r.conv_id: r for r in chat.digest_chats(chat.format_chats(t, path), path).collect()}
    sha = lambda s: hashlib.sha256(s.encode()).hexdigest()
    assert got[1].n_turns == 3 and got[1].loss_sha256 == sha("ça 🙂 one two\n") and got[1].loss_chars == len("ça 🙂 one two\n")
    assert got[1].turns_sha256 == sha("user\nhi\nassistant\nça 🙂 one\nassistant\n two\n\n")
    assert got[2].loss_chars == 0 and got[2].loss_sha256 == sha("") and got[2].loss_tokens == 0
    assert got[3].loss_sha256 == sha(c) and got[3].turns_sha256 == sha(f"\n{c}\nassistant\n{c}\n") and None in got and got[4].loss_chars == 0
    assert chat.format_chats(t.limit(0), path).count() == 0


# 4 -------------------------------------------------------------------------------------------------
def test_line_dedup(spark):
    run = "a\nb\nc\nd"
    texts = [None, "", "x\ny", run, f"p\n{run}\nq", "a\nb\nc\na\nb\nc", "\n\n\n\n", "\n\n\n\n", run, "\n".join(f"l{i}" for i in range(5000))]
    got = {r.doc_id: r for r in linededup.dedup_lines(docs_of(spark, texts)).collect()}
    assert got[0].text is None and got[1].text == "" and got[2].text == "x\ny" and got[3].n_removed == 0
    assert got[4].text == "p\nq" and got[4].n_removed == 4 and got[5].text == "" and got[8].text == ""
    assert got[6].text == got[7].text == "\n\n\n\n" and got[9].n_lines == 5000 and got[9].n_removed == 0
    same = linededup.dedup_lines(docs_of(spark, [run, run], [1, 1])).collect()
    assert [r.text for r in same] == [run, run]
    assert linededup.dedup_lines(docs_of(spark, [])).count() == 0


# 5 -------------------------------------------------------------------------------------------------
def test_licences(spark, rng):
    plain = [words(rng, 20) + " the of this work is a use" for _ in range(300)]
    texts = [None, "", "\n".join([*plain[:5], "Released under the MIT License."]), "We apply for a license to the mit campus.", plain[9] + "\nLicensed under CC BY-NC 4.0.", "SPDX-License-Identifier: GPL-3.0-or-later", "x " * 20000 + "\nLicensed under the Apache License, Version 2.0.", *plain]
    docs = docs_of(spark, texts)
    model = licences.fit(licences.negatives_of(docs, 200))
    got = sorted((r.doc_id, r.paragraph, r.family) for r in licences.scan(docs, model).where("confirmed").collect())
    assert got == [(2, 5, "mit"), (4, 1, "cc-by-nc"), (5, 0, "gpl"), (6, 1, "apache-2.0")]
    r = licences.scan(docs, model).where("doc_id = 2").first()
    assert abs(model.probabilities(licences._words("Released under the MIT License.")).max() - r.probability) < 1e-9
    twice = licences.scan(docs_of(spark, [texts[2]] * 2, [1, 1]), model)
    assert twice.count() == 2 and licences.scan(docs.limit(0), model).count() == 0


def test_wrapped_licences(spark, rng):
    plain = [words(rng, 20) + " the of this work is a use" for _ in range(300)]
    notices = [
        ("mit", "", "Permission is hereby granted, free of charge, to any person obtaining a copy\nof this software and associated documentation files (the \"Software\"), to deal"),
        ("gpl", " * ", "This program is free software: you can redistribute it and/or modify\nit under the terms of the GNU General Public License as published by\nthe Free Software Foundation, either version 3 of the License, or"),
        ("bsd", "// ", "Redistribution and use in source and binary forms, with or without\nmodification, are permitted provided that the following conditions\nare met:"),
        ("agpl", "dnl ", "This program is free software: you can redistribute it and/or modify\nit under the terms of the GNU Affero General Public License as published\nby the Free Software Foundation, either version 3"),
        ("isc", "# ", "Permission to use, copy, modify, and/or distribute this software for any\npurpose with or without fee is hereby granted, provided that the above\ncopyright notice and this permission notice appear in all copies."),
        ("epl", "", "This program and the accompanying materials\nare made available under the terms of the Eclipse Public License 2.0\nwhich is available at https://www.eclipse.org/legal/epl-2.0/"),
        ("cc0", "", "To the extent possible under law, the author has waived all\ncopyright and related or neighboring rights to this\nwork."),
        ("unlicense", "; ", "This is free and unencumbered software\nreleased into the public domain."),
        ("mit", "", "\n".join("Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files".split())),
    ]
    texts = ["\n".join([plain[2 * i], "", *(mark + p for p in n.split("\n")), plain[2 * i + 1]]) for i, (_, mark, n) in enumerate(notices)]
    twice = notices[0][2] + "\n\n" + notices[0][2]
    docs = docs_of(spark, [*texts, twice, "Permission is hereby granted, free of charge, to any person obtaining a copy\nof a book", *plain])
    model = licences.fit(licences.negatives_of(docs.where("doc_id > 10"), 200))
    got = sorted((r.doc_id, r.paragraph, r.family) for r in licences.scan(docs, model).where("confirmed").collect())
    assert got == [*((i, 2, f) for i, (f, _, _) in enumerate(notices)), (9, 0, "mit"), (9, 3, "mit")]
    same = licences.scan(docs_of(spark, [texts[0]] * 2, [1, 1]), model).where("confirmed")
    assert same.count() == 2


# 6 -------------------------------------------------------------------------------------------------
def fill(sizes, weights, total, cap):
    target, free = dict.fromkeys(sizes, 0.0), set(sizes)
    left = total
    while free:
        w = sum(weights[s] for s in free)
        over = {s for s in free if left * weights[s] / w > cap * sizes[s] + 1e-9}
        if not over:
            return target | {s: left * weights[s] / w for s in free}
        for s in over:
            target[s] = cap * sizes[s]
            left -= target[s]
        free -= over
    return target


def test_mixing(spark, rng):
    texts = [words(rng, rng.randrange(0, 90)) for _ in range(900)] + [None, "", " \t\n", "one"]
    sources = [rng.choice(["b", "a", "a", "a", "c", "Z", None, "é"]) for _ in texts]
    docs = docs_of(spark, texts, sources=sources)
    got = mixing.mix(docs).collect()
    size, by = lambda t: len(re.findall(r"[^\x20\x09-\x0D]+", t or "")), collections.Counter()
    for t, s in zip(texts, sources, strict=True):
        by[s] += size(t)
    order = sorted((s for s in by if s is not None)) + [None]
    want = fill(by, {s: (5, 2, 1)[i % 3] for i, s in enumerate(order)}, 1.5 * sum(by.values()), 2)
    taken = collections.Counter()
    for r in got:
        assert r["size"] == size(texts[r.doc_id]) and abs(r.target - want[r.source]) < 1e-6 and 0 <= r.copies <= 2
        taken[r.source] += r.copies * r["size"]
    assert all(abs(taken[s] - want[s]) <= 90 for s in by)
    again = {r.doc_id: r.copies for r in mixing.mix(docs.repartition(5)).collect()}
    assert again == {r.doc_id: r.copies for r in got}
    out = mixing.repeat_documents(docs)
    assert out.columns == docs.columns and collections.Counter(r.doc_id for r in out.collect()) == collections.Counter({r.doc_id: r.copies for r in got if r.copies})
    dup = docs_of(spark, ["a b"] * 6, [1] * 6, ["s"] * 6)
    assert mixing.repeat_documents(dup).count() == mixing.mix(dup).agg(F.sum("copies")).first()[0] == 9
    assert mixing.mix(docs.limit(0)).count() == 0 and mixing.repeat_documents(docs.limit(0)).count() == 0


# 7 -------------------------------------------------------------------------------------------------
def test_url_rules_and_model(spark):
    cases = [(None, "", "", None), ("no scheme", "", "", None), ("HTTP://WWW.Example.COM/en/a?x#y", "www.example.com", "/en/a", "www.example.com/en/"), ("http://a.example.com/en/", "a.example.com", "/en/", "example.com/en/"), ("x://notexample.com/en/", "notexample.com", "/en/", "com/"), ("x://example.com?q", "example.com", "", None), ("x://a.net/fr/1", "a.net", "/fr/1", "net/fr/"), ("x://a.net/es/#f", "a.net", "/es/", "net/es/"), ("x://Ünet.net/de", "Ünet.net", "/de", None), ("x://a://b/c", "a:", "//b/c", None)]
    pages = spark.createDataFrame([(i, c[0], "h") for i, c in enumerate(cases)], "page_id long, url string, host string").withColumn("rule", F.lit(1))
    got = {r.page_id: r for r in urls.judge_urls(pages, urls.RULES).collect()}
    for i, (_, host, path, rule) in enumerate(cases):
        assert (got[i].host, got[i].path, got[i].rule) == (host, path, rule)
        if rule:
            assert got[i].verdict == dict(urls.RULES)[rule]
    good = [(f"http://news{i}.org/article/{i}", True) for i in range(200)]
    bad = [(f"http://casino{i}.win/bet/{i}", False) for i in range(200)]
    model = urls.fit(spark.createDataFrame([*good, *bad, (None, True), ("", False)], "url string, accepted boolean"))
    import pyarrow as pa

    s = model.scores(pa.array(["http://news9.org/article/x", "http://casino7.win/bet/z", "", None]))
    assert s[0] > model.threshold > s[1] and s[2] == s[3] == 0
    assert urls.judge_urls(pages.limit(0), urls.RULES).count() == 0
    only_good = urls.judge_urls(spark.createDataFrame([(1, "http://q.org/a")], "page_id long, url string"), urls.RULES).first()
    assert only_good.verdict == "allow"


def test_url_probabilities_against_dictionaries():
    import pyarrow as pa

    texts = ["ab/ab?9", "abc", "zz.zz", ""]
    codes, sizes = urls.grams(pa.array(texts))
    assert sizes.tolist() == [7, 3, 5, 0] and len(codes) == 15
    table = urls.log_probabilities(np.bincount(codes, minlength=urls.SYMBOLS**4)).reshape((urls.SYMBOLS,) * 4)
    assert np.allclose(np.exp(table[0, 0, 0]).sum(), 1) and np.allclose(np.exp(table[1, 2, 3]).sum(), 1)
    text = [[0, 0, 0, *(urls._table()[np.frombuffer(t.encode(), np.uint8)])] for t in texts]

    def p(ctx, x):
        if ctx is None:
            return 1 / urls.SYMBOLS
        seen = collections.Counter(t[i] for t in text for i in range(3, len(t)) if tuple(t[i - len(ctx) : i]) == ctx)
        n, kinds, low = sum(seen.values()), len(seen), p(ctx[1:] if ctx else None, x)
        return (seen[x] + kinds * low) / (n + kinds) if n else low

    a, b = 1, 2
    for ctx, x in (((0, 0, 0), a), ((0, 0, a), b), ((a, b, 3), 9), ((9, 9, a), b)):
        assert np.isclose(np.exp(table[ctx][x]), p(ctx, x))


# 8 -------------------------------------------------------------------------------------------------
def test_quality_held_out_accuracy(spark, rng):
    good = [" ".join(rng.choice(["the", "house", "of", "green,", "stories.", "and"]) for _ in range(rng.randrange(5, 80))) for _ in range(300)]
    bad = [" | ".join(rng.choice(["BUY", "$$$", "%%%", "now!!", "x9"]) for _ in range(rng.randrange(5, 80))) for _ in range(150)]
    texts = [*good, *bad, None, "", "y" * 200000]
    docs = docs_of(spark, texts)
    labels = spark.createDataFrame([(i, int(i < 300), 0) for i in range(450)] + [(3, 1, 0), (None, 1, 0), (9999, 0, 0), (5, None, 0)], "doc_id long, quality int, toxic int")
    x = quality.extract(docs)
    got = {r.doc_id: r for r in quality.score_extracted(x, quality.fit(x, labels)).collect()}
    assert len(got) == len(texts) and all(0 <= r.score <= 1 and r.predicted == int(r.score >= 0.5) for r in got.values())
    assert all(r.held_out == (zlib.crc32(str(i).encode()) % 3 == 1) for i, r in got.items())
    held = [i for i in range(450) if got[i].held_out]
    assert np.mean([got[i].predicted == int(i < 300) for i in held]) > 0.95
    kept = quality.keep_good(docs, labels)
    assert kept.columns == docs.columns and {r.doc_id for r in kept.collect()} == {i for i, r in got.items() if r.predicted}
    none = quality.fit(x, labels.limit(0))
    assert none.scores(np.zeros((2, len(quality.FEATURES)))).tolist() == [0.5, 0.5]
    assert quality.keep_good(docs.limit(0), labels).count() == 0


def test_discriminant_is_a_density_ratio():
    r = np.random.default_rng(0)
    x = {k: r.normal(k, 1 + k, (400, 3)) for k in (0, 1)}
    m = quality.train({k: (len(v), v.sum(0), v.T @ v) for k, v in x.items()}, 0.0, 0.0)
    z = r.normal(0, 2, (20, 3))

    def density(k):
        c = np.cov(x[k].T, bias=True)
        d = z - x[k].mean(0)
        return 0.5 * np.exp(-0.5 * np.einsum("ij,jk,ik->i", d, np.linalg.inv(c), d)) / np.sqrt(np.linalg.det(c))

    assert np.allclose(m.scores(z), density(1) / (density(0) + density(1)))


# 9 -------------------------------------------------------------------------------------------------
def brute_groups(texts, k, per_100):
    pattern, sets = re.compile(rb"[^\x20\x09-\x0D]+"), {}
    for i, t in texts:
        v = pattern.findall((t or "").encode().lower())
        sets[i] = {tuple(v[j : j + k]) for j in range(len(v) - k + 1)} if len(v) >= k else {tuple(v)} if v else set()
    parent = {i: i for i in sets}

    def find(a):
        while parent[a] != a:
            a = parent[a]
        return a

    for a in sets:
        for b in sets:
            if a < b and sets[a] and 100 * len(sets[a] & sets[b]) >= per_100 * len(sets[a] | sets[b]):
                x, y = find(a), find(b)
                parent[max(x, y)] = min(x, y)
    return {i: (len(s), find(i)) for i, s in sets.items()}


@pytest.mark.parametrize(("k", "per_100"), [(3, 90), (5, 80), (2, 60)])
def test_ngram_join_against_all_pairs(spark, k, per_100):
    rng = random.Random(k)
    base = [words(rng, rng.randrange(1, 90), 60).split() for _ in range(40)]
    texts = [None, "", " \n ", "One", "one", "A b", "a  B", words(rng, 4000)]
    for b in base:
        for _ in range(rng.randrange(1, 7)):
            v = list(b)
            for _ in range(rng.randrange(4)):
                v[rng.randrange(len(v))] = f"w{rng.randrange(60)}"
            texts.append(" ".join(v).upper() if rng.random() < 0.3 else "\t".join(v))
    common = words(rng, 40)
    texts += [f"{common} {words(rng, rng.randrange(12))}" for _ in range(60)]
    rows = list(enumerate(texts))
    rng.shuffle(rows)
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in ngramjoin.similar_groups(spark.createDataFrame(rows, "doc_id long, text string").withColumn("n", F.lit(1)), k, per_100).collect()}
    assert got == brute_groups(rows, k, per_100)


def test_ngram_join_edges(spark):
    got = ngramjoin.similar_groups(docs_of(spark, ["a b c", "a b c", "x", None], [None, 4, 2, 3])).collect()
    assert {(r.doc_id, r.component_id) for r in got} == {(None, None), (4, 4), (2, 2), (3, 3)}
    same = docs_of(spark, ["a b c d e f"] * 3 + ["z"], [7, 7, 5, 9])
    kept = ngramjoin.keep_first(same)
    assert sorted(r.doc_id for r in kept.collect()) == [5, 9] and kept.columns == same.columns
    assert ngramjoin.similar_groups(same.limit(0)).count() == 0


def test_word_hashes_follow_words():
    h = ngramjoin.WordHasher()
    a, at = h.words([b"The  cat\tsat", b"", b"the CAT", "été Ét".encode()])
    assert at.tolist() == [0, 3, 3, 5, 7] and a[0] == a[3] and a[1] == a[4] and len(set(a.tolist())) == 5


# 10 ------------------------------------------------------------------------------------------------
def test_walk_gives_pairs_in_order_once():
    r = np.random.default_rng(1)
    x = ann.MultiIndex(r.normal(size=(6, 4)), r.normal(size=(5, 3)), np.ones((6, 5), int))
    q = r.normal(size=7)
    seen = list(x.walk(q))
    sums = [x.first[i] @ q[:4] + x.second[j] @ q[4:] for i, j in seen]
    assert len(set(seen)) == 30 and np.all(np.diff(sums) <= 1e-12)


def test_nearest(spark):
    r = np.random.default_rng(2)
    v = r.normal(size=(600, 8)).astype("f4")
    v[300:340] = v[0]
    rows = [(i, [float(x) for x in v[i]]) for i in range(600)]
    odd = [(1000, None), (1020, []), (1040, [0.0] * 8), (1060, [1.0, None] + [0.0] * 6), (1080, [float("nan")] + [1.0] * 7), (1100, [float("inf")] + [1.0] * 7), (None, [1.0] * 8), (1120, [1.0] * 3)]
    table = ann.usable(spark.createDataFrame(rows + odd, "vec_id long, embedding array<float>").withColumn("rank", F.lit(1)), "vec_id", "embedding")
    assert table.count() == 600
    index, placed = ann.build_index(table, recall=0.97)
    got = collections.defaultdict(list)
    for x in ann.nearest(placed.where("id % 20 = 0"), placed, index).orderBy("query_id", "rank").collect():
        got[x.query_id].append((x["rank"], x.vec_id, x.score))
    hit = 0
    d = v.astype(float)
    for q in range(0, 600, 20):
        s = ann.exact_scores(np.repeat(d[q : q + 1], 600, 0), d)
        s[q] = -np.inf
        true = set(np.lexsort((np.arange(600), -s))[:20].tolist())
        assert [g[0] for g in got[q]] == list(range(1, 21)) and all(abs(g[2] - s[g[1]]) < 1e-12 for g in got[q])
        assert [(-g[2], g[1]) for g in got[q]] == sorted((-g[2], g[1]) for g in got[q])
        hit += len(true & {g[1] for g in got[q]})
    assert hit / 600 >= 0.9
    few = table.where("id < 7")
    index, placed = ann.build_index(few)
    assert ann.nearest(placed.where("id = 0"), placed, index).count() == 6


def test_nearest_of_nothing(spark, tmp_path):
    spark.createDataFrame([(1, None)], "vec_id long, embedding array<float>").write.parquet(f"{tmp_path}/embeddings.parquet")
    assert ann.op10_nearest(spark, str(tmp_path)).count() == 0


def test_nearest_without_structure(spark):
    r = np.random.default_rng(5)
    v = r.normal(size=(3000, 64))
    v[1000:1500] = v[7]  # a crowd of one vector, and one id for many rows
    rows = [(i if i < 2900 else 2900, [float(x) for x in v[i]]) for i in range(3000)]
    table = ann.usable(spark.createDataFrame(rows, "vec_id long, embedding array<double>"), "vec_id", "embedding")
    index, placed = ann.build_index(table)
    got = collections.defaultdict(set)
    for x in ann.nearest(placed.where("id % 100 = 0 and id < 2900"), placed, index).collect():
        got[x.query_id].add(round(x.score, 9))
    hit = total = 0
    for q in range(0, 2900, 100):
        s = v @ v[q]
        s[q] = -np.inf
        best = sorted((round(float(x), 9) for x in s), reverse=True)[:20]
        hit += sum(b in got[q] for b in best)
        total += 20
    assert hit / total >= 0.9


def test_ngram_join_hot_passage(spark, rng):
    """One passage in every document, and one large family of near copies beside it."""
    common = words(rng, 30)
    texts = [f"{words(rng, rng.randrange(1, 30), 3000)} {common}" for _ in range(400)]
    base = words(rng, 60, 3000).split()
    for _ in range(300):
        v = list(base)
        for _ in range(rng.randrange(6)):
            v[rng.randrange(len(v))] = words(rng, 1, 3000)
        texts.append(" ".join(v))
    rows = list(enumerate(texts))
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in ngramjoin.similar_groups(spark.createDataFrame(rows, "doc_id long, text string"), 3, 80).collect()}
    assert got == brute_groups(rows, 3, 80)


def test_ngram_join_one_id_of_several_texts(spark):
    texts = ["a b c d e f g", "q r s t u v w", "a b c d e f g", "q r s t u v w"]
    got = {(r.doc_id, r.component_id) for r in ngramjoin.similar_groups(spark.createDataFrame(list(zip([5, 5, 7, 3], texts, strict=True)), "doc_id long, text string"), 3, 80).collect()}
    assert got == {(5, 3), (7, 3), (3, 3)}


def test_words_of_long_texts():
    h = ngramjoin.WordHasher()
    text = " ".join(f"w{i % 977}" for i in range(90_000)).encode() + b" " + b"x" * 600_000 + b" end"
    long, at = h.words([text])
    short, _ = h.words([b"w0 w1 end"])
    assert at.tolist() == [0, 90_002] and long[0] == short[0] == long[977] and long[1] == short[1] and long[-1] == short[-1]


def test_leaks_by_many_blocks(spark, rng):
    items = [words(rng, 12, 900) + "?" for _ in range(60)]
    bench = spark.createDataFrame([(i, t) for i, t in enumerate(items)] + [(0, items[0])] * 3, "item_id long, text string")
    docs = docs_of(spark, [f"{words(rng, 40)} {items[i]} {words(rng, 40)}" for i in range(0, 60, 7)] + [words(rng, 90) for _ in range(20)])
    one = decontaminate.find_leaks(docs, bench).orderBy("doc_id", "item_id").collect()
    many = decontaminate.find_leaks(docs, bench, limit=60).orderBy("doc_id", "item_id").collect()
    near = lambda rows: [(*r[:2], round(r.score, 9), *r[3:]) for r in rows]
    assert len(decontaminate.write_indexes(bench, 60)) > 3 and near(one) == near(many)
    assert collections.Counter((r.doc_id, r.item_id) for r in one) == {(k, i): 4 if i == 0 else 1 for k, i in enumerate(range(0, 60, 7))}
    assert decontaminate.remove_leaked(docs, bench, limit=60).count() == 20


def test_chats_without_an_id(spark):
    rows = [(None, i, "user", "x") for i in range(50)]
    got = chat.format_chats(spark.createDataFrame(rows, "conv_id long, turn long, role string, text string"), _tokenizer_assets.path("byte_bpe_50k.json"))
    assert got.count() == 50


def test_licence_lines_against_a_plain_scorer(spark, rng):
    pieces = [t for f in licences.TEMPLATES.values() for t in f]
    lines = [" ".join([words(rng, rng.randrange(5)), *rng.choice(pieces).split()[: rng.randrange(2, 30)], words(rng, rng.randrange(5))]) for _ in range(150)] + list(licences.TALK)
    docs = docs_of(spark, lines)
    model = licences.fit(licences.negatives_of(docs_of(spark, [words(rng, 20) + " the of this work is a use" for _ in range(200)]), 200))
    want = set()
    for i, t in enumerate(lines):
        w = licences._words(t)
        p = model.probabilities(w)
        if p[:-1].max() >= model.least and licences._grams(w) & set(model.vocabulary):
            family = model.families[int(np.argmax(p[:-1]))]
            share = max(len(licences._grams(w) & licences._grams(licences._words(x))) / len(licences._grams(licences._words(x))) for x in licences.TEMPLATES[family])
            want.add((i, family, round(share, 9), share >= 0.8))
    got = {(r.doc_id, r.family, round(r.similarity, 9), r.confirmed) for r in licences.scan(docs, model).collect()}
    assert got == want and not any(g[0] >= 150 and g[3] for g in got)
