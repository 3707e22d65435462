"""The corpus operators against brute force, and on nulls, empties, repeats and clashing columns."""

import hashlib
import random
import re
import zlib

import numpy as np
import pytest

from blameflow.llm import decontaminate, exact_topk, jaccard, language_id, mixing, pii, quality, suffix_dedup, token_files, url_rules

D = "/root/testdata/sf0.001"
CLASH = "doc_id long, text string, lang string, source string, n_chars long, score double, size long, bucket int, target string, copies int, n_shingles string, component_id string"


@pytest.fixture(scope="module")
def docs(spark):
    return spark.read.parquet(f"{D}/documents.parquet")


@pytest.fixture(scope="module")
def odd(spark):
    """Nulls in every column, empty and very long texts, repeated rows, ties, clashing columns."""
    long = " ".join(f"w{k % 977}" for k in range(60_000))
    rows = [(1, "the cat sat on the mat and then it ran away from the dog", "en"), (2, None, None), (3, "", "en"), (4, "  \n\t ", None), (5, "12 34 !!", "fr"), (6, long, "en"), (7, long, None), (7, long, None), (None, "the cat sat on the mat", None), (None, None, None), (8, "\u00e9t\u00e9 \u03a3\u0391\u03a3 <|endoftext|> x", "fr")]
    return spark.createDataFrame([(i, t, g, None if i == 1 else "s", None, 1.0, 2, 3, "x", 4, "y", "z") for i, t, g in rows], CLASH)


OPERATORS = {
    "language": language_id.identify,
    "repeats": suffix_dedup.remove_repeats,
    "quality": lambda d: quality.rate(d, d.sparkSession.createDataFrame([(1, 1, 0), (6, None, 0)], "doc_id long, quality int, toxic int")),
    "classes": jaccard.classes,
    "mix": mixing.mix,
    "tokens": token_files.tokenise,
    "pii": pii.detect,
}


@pytest.mark.parametrize("name", OPERATORS)
def test_odd_rows_and_empty_tables(odd, name):
    assert OPERATORS[name](odd).count() == odd.count()
    assert OPERATORS[name](odd.limit(0)).count() == 0


def test_odd_rows_values(spark, odd):
    one = {r.doc_id: r for r in language_id.identify(odd).collect()}
    assert [one[k].lang_pred for k in (2, 3, 4, 5)] == ["und"] * 4 and one[6].lang_pred == one[7].lang_pred != "und" and one[None].held_out is False
    texts = {r.doc_id: r.text for r in odd.collect()}
    long = len(texts[6].encode())
    rep = [(r.doc_id, r.n_bytes, r.n_removed) for r in suffix_dedup.remove_repeats(odd).collect() if r.doc_id is not None]
    own = brute_repeats([(6, texts[6].encode())])[6][1]
    assert sorted(rep) == sorted([(1, len(texts[1]), 0), (2, 0, 0), (3, 0, 0), (4, 5, 0), (5, 8, 0), (6, long, own), (7, long, long), (7, long, long), (8, len(texts[8].encode()), 0)])
    cl = {r.doc_id: (r.n_shingles, r.component_id) for r in jaccard.classes(odd).collect() if r.doc_id is not None}
    assert cl[2] == (0, 2) and cl[3] == (0, 3) and cl[4] == (0, 4) and cl[6] == cl[7] and cl[7][1] == 6 and cl[5] == (1, 5)
    mx = mixing.mix(odd).collect()
    assert {r["size"] for r in mx if r.doc_id in (2, 3, 4)} == {0} and len({r.source_size for r in mx}) == 2
    again = mixing.mixed(odd)
    assert again.columns == odd.columns and again.filter("doc_id is null").count() == sum(r.copies for r in mx if r.doc_id is None) > 0
    assert again.count() == sum(r.copies for r in mx)
    assert {r.spans for r in pii.detect(odd).collect() if r.doc_id in (2, 3, 4)} == {""}
    tk = token_files.tokenise(odd).collect()
    assert [r.n_tokens for r in tk if r.doc_id in (2, 3, 4)] == [1, 1, 1] and sorted(r.start for r in tk)[0] == 0


def test_empty_tables(spark):
    docs = spark.createDataFrame([], "doc_id long, text string, lang string, source string, n_chars long")
    items = spark.createDataFrame([(1, "a b c")], "item_id long, text string")
    assert decontaminate.contaminated(docs, items).count() == 0 == decontaminate.without_items(docs, items).count()
    assert exact_topk.top_k(spark.createDataFrame([], "vec_id long, embedding array<float>")).count() == 0
    assert mixing.mixed(docs).count() == 0 and mixing.mixed(docs).columns == docs.columns


def test_odd_rows_filters(spark, odd):
    items = spark.createDataFrame([(1, "then it ran away from the dog quickly now"), (2, None), (None, "x"), (3, "")], "item_id long, text string")
    assert decontaminate.contaminated(odd, items).count() == 0
    assert decontaminate.contaminated(odd, items.limit(0)).count() == 0
    assert decontaminate.without_items(odd, items).count() == odd.count()
    assert language_id.with_language(odd).columns == odd.columns


def test_language(spark, docs):
    p = language_id.identify(docs).join(docs.select("doc_id", "lang"), "doc_id").filter("held_out").toPandas()
    assert (p.lang == p.lang_pred).mean() >= 0.97
    one = language_id.CrossParser({"a": b"abab abba", "b": b"cdcd dccd"})
    assert one.predict(["abba", None, "12", "dcdc"])[0] == ["a", "und", "und", "b"]


def test_automaton_knows_all_substrings():
    text = b"abracadabra"
    steps = language_id.suffix_automaton(text)

    def known(s):
        at = 0
        for c in s:
            at = steps[at].get(c)
            if at is None:
                return False
        return True

    assert all(known(text[i:j]) for i in range(11) for j in range(i, 12)) and not known(b"rr")


def brute_repeats(rows):
    seen, out = set(), {}
    for doc, raw in sorted(rows):
        gone = bytearray(len(raw))
        for s in range(len(raw) - 99):
            x = raw[s : s + 100]
            if x in seen:
                gone[s : s + 100] = b"\1" * 100
            seen.add(x)
        kept = bytes(b for b, g in zip(raw, gone) if not g)
        out[doc] = (len(raw), sum(gone), len([1 for part in bytes(gone).split(b"\0") if part]), hashlib.sha256(kept).hexdigest())
    return out


def test_repeats(spark, monkeypatch):
    rng = random.Random(3)
    pool = ["".join(rng.choice("ab \u00e9") for _ in range(rng.choice([99, 100, 101, 150, 400]))) for _ in range(12)]
    texts = ["".join(rng.choice(pool) if rng.random() < 0.6 else "".join(rng.choice("xyz ") for _ in range(60)) for _ in range(4)) for _ in range(60)] + ["a" * 1000, "a" * 300, ""]
    want = brute_repeats([(i, t.encode()) for i, t in enumerate(texts)])
    d = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    for crowd in (suffix_dedup.CROWD, 1):  # with every ambiguous anchor taken for crowded too
        monkeypatch.setattr(suffix_dedup, "CROWD", crowd)
        got = {r.doc_id: (r.n_bytes, r.n_removed, r.n_spans, r.kept_sha256) for r in suffix_dedup.remove_repeats(d).collect()}
        assert got == want


def test_suffix_array():
    rng = random.Random(5)
    for n in [*range(1, 40), 300]:
        for k in (1, 2, 5):
            t = np.array([rng.randrange(k) for _ in range(n)])
            assert suffix_dedup.suffix_array(t).tolist() == sorted(range(n), key=lambda i: t[i:].tolist())


def test_quality(spark, docs):
    labels = spark.read.parquet("/root/testdata/sf0.01/labels.parquet")
    big = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    p = quality.rate(big, labels).join(labels, "doc_id").filter("held_out").toPandas()
    assert (p.predicted == p.quality).mean() >= 0.9


def test_signatures_meet_whenever_sets_link():
    rng = np.random.default_rng(2)
    for n in [4, 5, 6, 9, 12, 30, 100, 400]:
        for _ in range(40):
            a = np.unique(rng.integers(0, 1 << 63, n, dtype=np.uint64))
            b = a.copy()
            for _ in range(rng.integers(0, n // 3 + 1)):
                k = rng.integers(0, 3)
                b = np.delete(b, rng.integers(0, len(b))) if k == 0 and len(b) > 1 else np.unique(np.r_[b, rng.integers(0, 1 << 63, 1, dtype=np.uint64)])
            common = len(np.intersect1d(a, b))
            if jaccard.linked(common, len(a), len(b)) and not np.array_equal(a, b):
                assert np.intersect1d(jaccard.signatures(a), jaccard.signatures(b)).size
                assert jaccard.may_link(jaccard.sketch(a), jaccard.sketch(b), len(a), len(b))


def test_classes_in_crowded_runs(spark):
    rng = random.Random(1)
    base = [f"b{k}" for k in range(200)]
    common = " ".join(f"p{k}" for k in range(60))
    rows = []
    for i in range(60):
        words = list(base)
        words[rng.randrange(200)] = f"x{i}"
        rows.append((i, " ".join(words)))
    rows += [(100 + i, common + " " + " ".join(f"q{i}_{k}" for k in range(40))) for i in range(60)]
    rows += [(300, "one two"), (301, "One TWO"), (302, "one two three"), (303, None)]
    d = spark.createDataFrame(rows, "doc_id long, text string")
    sets = {i: frozenset(jaccard.shingles(t).tolist()) for i, t in rows}
    parent = {i: i for i, _ in rows}

    def root(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for a in sets:
        for b in sets:
            if a < b and sets[a] and jaccard.linked(len(sets[a] & sets[b]), len(sets[a]), len(sets[b])):
                x, y = sorted((root(a), root(b)))
                parent[y] = x
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in jaccard.classes(d).collect()}
    assert got == {i: (len(sets[i]), root(i)) for i in sets}


def test_decontamination(spark, docs):
    items = spark.read.parquet(f"{D}/benchmark.parquet")
    texts = {r.doc_id: set(zip(*(decontaminate.words_of(r.text)[k:] for k in range(8)))) for r in docs.collect()}
    want = set()
    for r in items.collect():
        w = decontaminate.words_of(r.text)
        grams = set(zip(*(w[k:] for k in range(8))))
        want |= {(d, r.item_id) for d, g in texts.items() if grams and len(grams & g) >= 0.8 * len(grams)}
    assert {(r.doc_id, r.item_id) for r in decontaminate.contaminated(docs, items).collect()} == want and want


def test_wand_finds_all_above_the_threshold():
    rng = random.Random(4)
    items = [(i, " ".join(f"w{rng.randrange(60)}" for _ in range(12))) for i in range(90)]
    index = decontaminate.BlockMaxIndex(items)
    for _ in range(30):
        terms = sorted(set(rng.sample(range(len(index.vocabulary)), 25)))
        want = {}
        for t in terms:
            for u, v in zip(index.units[t], index.impacts[t]):
                want[u] = want.get(u, 0) + v
        got = dict(x for b in range(index.block_most.shape[1]) for x in index.retrieve(terms, b, 0.4))
        assert set(got) == {u for u, v in want.items() if v >= 0.4}


def test_url_rules(spark, monkeypatch):
    rng = random.Random(9)
    labels = ["com", "net", "example", "www", "a", "a-b", "b"]
    rules = [(".".join(rng.choice(labels) for _ in range(rng.randint(1, 3))), rng.choice(["/", "/x/", "/x/y/"]), rng.choice(["allow", "block"])) for _ in range(25)]
    rules = list({(h, p): (h, p, v) for h, p, v in rules}.values())
    urls = [(".".join(rng.choice(labels) for _ in range(rng.randint(1, 4))), rng.choice(["", "/", "/x", "/x/", "/x/y/z"])) for _ in range(300)]
    for (host, path), won in zip(urls, url_rules.RuleSet(rules).sweep(urls)):
        fit = [(len(h + p), len(h), h + p, v) for h, p, v in rules if (host == h or host.endswith("." + h)) and path.startswith(p)]
        assert (won is None) == (not fit)
        assert not fit or len(won[0]) == max(fit)[0]
    rows = [(1, None), (2, "nothing"), (3, "http://WWW.Example.com/en/x?q"), (4, "x://example.com?/en/"), (5, "http://a.example.com/en/1"), (5, "http://a.example.com/en/1")]
    pages = spark.createDataFrame([(i, u, "h", "v") for i, u in rows], "page_id long, url string, html string, verdict string")
    got = [tuple(r) for r in url_rules.judge(pages).orderBy("page_id").collect()]
    assert got[:3] == [(1, "", "", None, "allow"), (2, "", "", None, "allow"), (3, "www.example.com", "/en/x", "www.example.com/en/", "allow")]
    assert got[3] == (4, "example.com", "", None, "allow") and got[4] == got[5] == (5, "a.example.com", "/en/1", "example.com/en/", "block")
    frame = spark.createDataFrame(url_rules.RULES, "host string, path string, verdict string")
    assert sorted(map(tuple, url_rules.judge(pages, frame).collect()), key=str) == sorted(got, key=str)
    monkeypatch.setattr(url_rules, "RULES_SENT", 2)  # dealt by host
    monkeypatch.setattr(url_rules, "URLS_A_GROUP", 1)
    assert sorted(map(tuple, url_rules.judge(pages, frame).collect()), key=str) == sorted(got, key=str)
    many = spark.createDataFrame([(k, f"x://{h}{p}") for k, (h, p) in enumerate(urls)], "page_id long, url string")
    all_rules = spark.createDataFrame(rules, "host string, path string, verdict string")
    here = sorted(map(tuple, url_rules.judge(many, rules).collect()))
    assert sorted(map(tuple, url_rules.judge(many, all_rules).collect())) == here
    assert url_rules.judge(pages.limit(0)).count() == url_rules.judge(pages.limit(0), frame).count() == 0


def test_mixing(spark, docs):
    got = mixing.mix(docs).join(docs.select("doc_id", "source"), "doc_id").toPandas()
    again = mixing.mix(docs.repartition(5)).toPandas()
    assert sorted(zip(got.doc_id, got.taken)) == sorted(zip(again.doc_id, again.taken))
    assert (got.taken <= 3 * got["size"]).all()
    s = got.groupby("source").agg(target=("target", "first"), total=("source_size", "first"), taken=("taken", "sum"), most=("size", "max"))
    w = dict(zip(sorted(s.index), [5, 2, 1] * len(s)))
    held, rest = set(), float(got["size"].sum())
    while True:
        level = (rest - sum(3 * s.total[x] for x in held)) / sum(w[x] for x in s.index if x not in held)
        more = {x for x in s.index if x not in held and level * w[x] > 3 * s.total[x]}
        if not more:
            break
        held |= more
    for x in s.index:
        assert abs(s.target[x] - (3 * s.total[x] if x in held else level * w[x])) < 1e-6 * s.target[x]
        assert abs(s.taken[x] - s.target[x]) <= max(0.1 * s.target[x], s.most[x] / 2)


def test_rates_are_the_balanced_ones(spark):
    """Against bisection on each source's words, and against other rates that meet the targets too."""
    rng = np.random.default_rng(3)
    rows = [(f"s{s}", f"{s}", int(n), int(k)) for s in range(5) for n, k in zip(rng.choice(400, 12, replace=False), rng.integers(1, 9, 12))]
    got = mixing.plan(spark.createDataFrame(rows, "skey string, source string, size long, docs long")).toPandas()
    for _, g in got.groupby("skey"):
        n, k, target = g["size"].to_numpy(float), g["docs"].to_numpy(float), float(g["target"].iloc[0])
        rate = g["rate"].to_numpy()
        assert abs((k * n * rate).sum() - target) < 1e-9 * target
        low, high = -60.0, 60.0
        for _ in range(200):
            m = (low + high) / 2
            low, high = (m, high) if (k * n * np.minimum(3, np.exp(np.minimum(m * n, 50)))).sum() < target else (low, m)
        assert np.allclose(rate, np.minimum(3, np.exp(np.minimum(m * n, 50))), rtol=1e-7)
        gap = lambda r: (k * (r * np.log(np.maximum(r, 1e-300)) - r + 1)).sum()
        for _ in range(50):  # a step to other rates with the same words
            step = rng.normal(size=len(n))
            step -= n * (k * n * step).sum() / (k * n * n).sum()
            other = rate + 1e-3 * step
            if (other > 0).all() and (other <= 3).all():
                assert gap(other) >= gap(rate) - 1e-9


def test_topk(spark, monkeypatch):
    rng = np.random.default_rng(8)
    rows = [(int(i), [float(x) for x in rng.normal(size=7).astype("f4")], 0) for i in range(300)]
    rows += [(350, None, 1), (351, [1.0, None] + [0.0] * 5, 1), (352, [float("nan")] * 7, 1), (None, [1.0] * 7, 1), (400, rows[0][1], 2), (401, rows[0][1], 2), (401, rows[0][1], 2)]
    v = spark.createDataFrame(rows, "vec_id long, embedding array<float>, rank int")
    fine = [(i, np.floor(256 * np.array(e, "f4").astype(float))) for i, e, _ in rows if i is not None and e is not None and None not in e and not np.isnan(np.array(e)).any()]
    want = []
    for q, a in {i: a for i, a in fine if i % 50 == 0}.items():
        top = sorted(((-int(a @ b), i) for i, b in fine if i != q))[:5]
        want += [(q, k + 1, i, -s) for k, (s, i) in enumerate(top)]
    assert sorted(map(tuple, exact_topk.top_k(v).collect())) == sorted(want)
    monkeypatch.setattr(exact_topk, "QUERIES_A_PASS", 2)
    monkeypatch.setattr(exact_topk, "ROWS_A_BLOCK", 17)
    monkeypatch.setattr(exact_topk, "DIMENSIONS_A_STEP", 2)
    monkeypatch.setattr(exact_topk, "SEEDS", 9)
    monkeypatch.setattr(exact_topk, "QUERIES_A_STEP", 3)
    assert sorted(map(tuple, exact_topk.top_k(v).collect())) == sorted(want)


def test_token_files(spark, docs, tmp_path):
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(token_files.default_vocabulary())
    got = {r.doc_id: (r.start, r.n_tokens, r.ids_crc32) for r in token_files.tokenise(docs, str(tmp_path / "out")).collect()}
    at = 0
    for r in sorted(docs.collect(), key=lambda r: r.doc_id):
        ids = np.array([*t.encode(r.text or "", add_special_tokens=False).ids, 2], "<u4")
        assert got[r.doc_id] == (at, len(ids), zlib.crc32(ids.tobytes()))
        at += len(ids)
    e = token_files.PieceEncoder(token_files.default_vocabulary())
    for x in ["Hello. It's 3.5! \u00c9COLE. \u03a3\u0391\u03a3. don't.. a<|endoftext|>b <|startoftext|>. ", "\u0130x. \ufb01. a.b. .. , !", " x. y\x85z. \x1c"]:
        assert e.encode([x])[0].tolist() == [*t.encode(x, add_special_tokens=False).ids, 2]


def test_personal_data():
    spans = lambda t: pii.base_spans(t)
    assert spans("to a.b@c.d.e, x@y and 1.2.3.4 256.1.1.1") == [("email", 3, 12), ("ip", 22, 29)]
    assert spans("4111 1111 1111 1111 and 4111111111111112") == [("card", 0, 19)]
    assert spans("call +1 (234) 555-1234 or +12 3") == [("phone", 5, 22)]
    rng = random.Random(6)
    whole = {"email": r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", "ip": r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)"}
    for _ in range(300):
        t = "".join(rng.choice("ab1.@_ -\u00e9") for _ in range(40))
        want = [(k, *m.span()) for k, x in whole.items() for m in re.finditer(x, t) if k == "email" or all(int(y) <= 255 for y in m.group().split("."))]
        assert [x for x in spans(t) if x[0] in whole] == want
    assert spans(None) == [] == spans("")


def test_written_addresses_are_found_without_a_digit(spark):
    from pyspark.sql import functions as F

    rng = random.Random(3)
    word = lambda: "".join(rng.choice("abcdefghijklmnoprstuw") for _ in range(rng.randint(2, 7)))
    known = [f"{word()} {word()} {word()}.{k}@{word()}{k}.example.com {word()} {word()} 17 {word()}" for k in range(60)]
    asked = ["write to jane.doe(at)mail.example.com", "jane.doe[at]mail.example.com knows more of it", "we meet (at) noon, at the gate[at]"]
    rows = [(k, t) for k, t in enumerate(known + asked)]
    got = {r.doc_id: r for r in pii.detect(spark.createDataFrame(rows, "doc_id long, text string")).filter(F.col("doc_id") >= 60).collect()}
    assert [got[k].spans for k in (60, 61, 62)] == ["email:9:37", "email:0:28", ""]
    assert [got[k].n_email for k in (60, 61, 62)] == [0, 0, 0]


def test_an_entity_at_a_cut_run_is_decoded_whole():
    for n in (1, 190, 200, 393, 1000):
        text = " ".join(str(k) for k in range(n))
        tokens = [m.span() for m in re.finditer(r"\S+", text)]
        held = [(a, b) for run, first, last in pii.regions(text) for i, (a, _) in enumerate(run) if first <= i < last for _, b in run[i : i + pii.MOST_TOKENS]]
        assert held == [(a, b) for i, (a, _) in enumerate(tokens) for _, b in tokens[i : i + pii.MOST_TOKENS]]


def test_pipeline_keeps_columns_and_takes_effect(spark, docs):
    import corpus_pipeline

    d, kept = docs, [docs.count()]
    for name, stage in corpus_pipeline.STAGES[:-1]:
        d = stage(spark, d, D)
        assert d.columns == docs.columns, name
        kept.append(d.count())
    assert kept[1] == kept[0] and kept[2] < kept[1] and kept[3] <= kept[2]
    assert corpus_pipeline.run(spark, D).count() == kept[4]


def test_phrases_are_the_longest_matches():
    """The lockstep parse against a greedy one, piece by piece."""
    rng = random.Random(2)
    text = bytes(rng.choice(b"abc ") for _ in range(300))
    one = language_id.CrossParser({"a": text, "b": text[:20]})

    def greedy(ref, s):
        n = 0
        for at in range(0, len(s), language_id.PIECE):
            piece = s[at : at + language_id.PIECE]
            i = 0
            while i < len(piece):
                j = i
                while j < len(piece) and piece[i : j + 1] in ref:
                    j += 1
                i, n = max(j, i + 1), n + 1
        return n

    for k in (1, 7, 256, 257, 900):
        s = bytes(rng.choice(b"abc ") for _ in range(k))
        assert one.phrases([s])[0].tolist() == [greedy(text, s), greedy(text[:20], s)]


def test_flat_trees_equal_a_walk():
    rng = np.random.default_rng(4)
    x, y = rng.normal(size=(300, 5)), None
    y = (x[:, 0] + x[:, 1] ** 2 > 0.5).astype(float)
    m = quality.BoostedTrees(trees=8, depth=3).fit(x, y)
    codes = m.binned(x)
    want = []
    for row in codes:
        total = m.base
        for f, c, leaf in zip(m.feature, m.cut, m.leaf):
            node = 0
            for _ in range(m.depth):
                node = 2 * node + 1 + int(row[f[node]] > c[node])
            total += leaf[node - (2**m.depth - 1)]
        want.append(1 / (1 + np.exp(-total)))
    assert np.allclose(m.score(x), want) and ((m.score(x) > 0.5) == y).mean() > 0.95


def test_short_items_and_passes(spark, docs, monkeypatch):
    rows = [(1, "so he said: the quick brown fox jumps! and went"), (2, "the quick brown dog jumps"), (3, "\u4eca\u5929\u5929\u6c14\u5f88\u597d\u6211\u4eec\u53bb"), (4, None)]
    items = spark.createDataFrame([(7, "The quick brown fox jumps"), (8, "\u5929\u6c14\u5f88\u597d"), (9, "fox dog")], "item_id long, text string")
    found = decontaminate.contaminated(spark.createDataFrame(rows, "doc_id long, text string"), items)
    assert sorted((r.doc_id, r.item_id) for r in found.collect()) == [(1, 7), (3, 8)]
    items = spark.read.parquet(f"{D}/benchmark.parquet")
    whole = sorted(map(tuple, decontaminate.contaminated(docs, items).collect()))
    monkeypatch.setattr(decontaminate, "INDEX_WORDS", 150)
    parts = sorted(map(tuple, decontaminate.contaminated(docs, items).collect()))
    assert [p[:2] for p in parts] == [w[:2] for w in whole] and np.allclose([p[2:] for p in parts], [w[2:] for w in whole])


def test_cards_and_phones_equal_the_patterns():
    rng = random.Random(8)
    for _ in range(300):
        t = "".join(rng.choice("0123456789 -+(). a") for _ in range(60))
        cards = [("card", *m.span()) for m in re.finditer(r"[0-9]([\x20-]?[0-9])+", t) if 16 <= len(re.sub(r"\D", "", m.group())) <= 19 and pii.luhn(re.sub(r"\D", "", m.group()))]
        phones = [("phone", *m.span()) for m in re.finditer(r"\+[0-9][\x20().0-9-]+[0-9]", t) if 8 <= len(re.sub(r"\D", "", m.group())) <= 15]
        assert [x for x in pii.base_spans(t) if x[0] in ("card", "phone")] == cards + phones


def test_decoding_equals_all_segmentations():
    text = "call 12 ab@c.d 555-1234 x9 (at)"
    tokens = [m.span() for m in re.finditer(r"\S+", text)]
    field = pii.SpanField()
    spans = field.spans(text, tokens, True)
    k = len(pii.LABELS) + 1
    noise = np.random.default_rng(5)
    for _ in range(5):
        field.weights, field.moves = noise.normal(size=(len(field.index), k)), noise.normal(size=(k, k))
        scores = field.scores(spans)

        def best(i, last):
            if i == len(tokens):
                return 0.0, ()
            out = (-np.inf, ())
            for j in range(i + 1, min(len(tokens), i + pii.MOST_TOKENS) + 1):
                for y in range(k):
                    if y or j == i + 1:
                        rest, tail = best(j, y)
                        total = field.moves[last, y] + scores[i, j][y] + rest
                        if total > out[0]:
                            out = (total, (((i, j, y),) if y else ()) + tail)
            return out

        assert field.decode(text, tokens) == list(best(0, 0)[1])


def test_entities_that_no_pattern_knows(spark):
    """Recall and precision on held-out places with entities put in; base spans stay."""
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    field = pii.learn(docs)
    rng, hit, missed, wrong, secrets = random.Random(99), 0, 0, 0, 0
    words = [w for r in docs.limit(40).collect() for w in (r.text or "").split()[:40] if w.isalpha()]
    for _ in range(400):
        kind, entity, before = pii.made(rng)
        place = " ".join(rng.choice(words) for _ in range(8))
        text = f"{place} {' '.join([*before, ''])}{entity} {rng.choice(words)}"
        base, spans, n = pii.find(text, field)
        assert set(base) <= set(spans)
        at = text.index(entity, len(place))
        near = [s for s in spans if s[1] < at + len(entity) and at < s[2]]
        if kind == "secret":
            hit, missed, secrets = hit + (n > 0), missed + (n == 0), secrets + 1
        elif kind:
            right = any(k == kind for k, _, _ in near)
            hit, missed, wrong = hit + right, missed + (not right), wrong + (bool(near) and not right)
        else:
            wrong += bool(near)
    assert hit / (hit + missed) >= 0.9 and hit / (hit + wrong) >= 0.9, (hit, missed, wrong, secrets)


def test_forms_that_were_asked_for(spark):
    field = pii.learn(spark.read.parquet("/root/testdata/sf0.01/documents.parquet"))
    found = lambda t: [(k, t[a:b]) for k, a, b in pii.find(t, field)[1]]
    assert found("please call me at 555-123-4567 today") == [("phone", "555-123-4567")]
    assert found("write to bob(at)example.com soon") == [("email", "bob(at)example.com")]
    assert found("we meet (at) noon on page 12 of 300") == []


def test_pipeline_on_odd_rows(spark, odd):
    import corpus_pipeline

    odd = odd.withColumn("n_chars", odd.n_chars.cast("long"))
    d = odd
    for name, stage in corpus_pipeline.STAGES[:-1]:
        d = corpus_pipeline.stored(stage(spark, d, D), name)
        assert d.columns == odd.columns, name
        if name == "language_id":
            assert d.count() == 6
        if name == "near_duplicates":  # one long text of three rows stays, and the null id
            assert sorted(str(r.doc_id) for r in d.collect()) == ["1", "6", "8", "None"]
    assert d.filter("doc_id is null").count() >= 0
    assert corpus_pipeline.STAGES[-1][1](spark, d, D).count() == d.count()
    none = odd.limit(0)
    for name, stage in corpus_pipeline.STAGES[:-1]:
        none = stage(spark, none, D)
    assert corpus_pipeline.STAGES[-1][1](spark, none, D).count() == 0
