"""Small cases against brute force: nulls, empty and long texts, ties, repeats, empty tables, other columns."""

import collections
import hashlib
import random
import re

import numpy as np
import pytest

from shapematch.llm import bpe, debruijn, hnsw, lines, mixing, ngram_join, quality_cnn, rules, secrets, token_counts

WORD = re.compile(r"[^\x20\x09-\x0D]+")
RNG = random.Random(4)
VOCAB = ["".join(RNG.choice("abcdefghij") for _ in range(RNG.randrange(2, 8))) for _ in range(300)]


def prose(n, rng=RNG):
    return " ".join(rng.choice(VOCAB) for _ in range(n))


BASE = prose(400)
EDGE = [None, "", " \n\t ", "one", "a b c d", BASE, BASE, BASE + " tail", "x" * 5000, "é̈ü ñ　b\x85c", prose(60) + "\n" + prose(60) + "\n" + prose(60)]
HARD = EDGE + [BASE.replace(" ", "\n", 3), "ab " * 120, "k v " * 60, prose(30) + " " + BASE[200:900], BASE.upper()]


@pytest.fixture
def hard(docs_of):
    return docs_of(HARD)


def test_rules_match_sql_and_brute_force(spark, hard, saved, duck):
    folder = saved(hard)
    got = {r.doc_id: r for r in rules.op5_adaptive_rules(spark, folder).collect()}
    cols, rows = duck(folder, rules.ORACLES["op5_adaptive_rules"])
    assert {tuple(getattr(got[r[cols.index("doc_id")]], c) for c in cols) for r in rows} == set(rows)
    for i, t in enumerate(HARD):
        w = WORD.findall(t or "")
        grams = [tuple(w[j : j + 3]) for j in range(len(w) - 2)]
        many = collections.Counter(grams)
        hit = {j + k for j, g in enumerate(grams) if many[g] > 1 for k in range(3)}
        ls = [x for x in (t or "").split("\n") if WORD.search(x)]
        assert (got[i].n_words, got[i].n_repeat_words, got[i].n_dup_lines) == (len(w), len(hit), len(ls) - len(set(ls)))


def test_rules_keep_columns_and_take_empty_tables(hard):
    more = hard.withColumnRenamed("n_chars", "_m_other")
    assert rules.filter_documents(more).columns == more.columns
    assert rules.filter_documents(hard.limit(0)).count() == 0


def test_secrets(spark, docs_of, saved, duck):
    texts = [None, "", "password=token: abcdefgh", "é API_KEY = 'abc123x' token:short AKIA" + "Z" * 16 + " AKIAZZ", "0123456789abcdef" * 3, "secret=token=abcdef",
             "-----BEGIN RSA PRIVATE KEY-----", "ghp_" + "a" * 36, "👍 Bearer " + "t" * 20, "kia aki"]
    folder = saved(docs_of(texts))
    got = {r.doc_id: r for r in secrets.op6_secret_scan(spark, folder).collect()}
    cols, rows = duck(folder, secrets.ORACLES["op6_secret_scan"])
    assert {tuple(getattr(got[r[cols.index("doc_id")]], c) for c in cols) for r in rows} == set(rows)
    assign = re.compile(secrets.RULES[0].pattern)
    for i, t in enumerate(texts):
        want = [(m.start(), 0, m.end()) for m in assign.finditer(t or "") if len(m[2]) >= 6]
        want += [(m.start(), 1, m.end()) for m in re.finditer("AKIA[A-Z0-9]+", t or "") if len(m[0]) >= 20]
        want += [(m.start(), 2, m.end()) for m in re.finditer("[0-9a-f]+", t or "") if len(m[0]) >= 24]
        line = ",".join(f"{secrets.BASE[k]}:{a}:{b}" for a, k, b in sorted(want))
        assert got[i].base_sha256 == hashlib.sha256(line.encode()).hexdigest(), t
    assert "private_key:0:31" in got[6].spans and got[7].spans.startswith("github:0:40") and "bearer" in got[8].spans


def test_trigram_queries_hold_for_all_matches():
    for rule in secrets.RULES:
        clauses = secrets.trigram_query(rule.pattern)
        for text in ("password: abcdef", "apikey=123456", "api_key='abcdef", "AKIA" + "A" * 16, "xoxb-" + "1" * 12, "AIza" + "b" * 35, "bearer " + "z" * 16):
            if re.search(rule.pattern, text):
                have = {text.lower()[i : i + 3] for i in range(len(text) - 2)}
                assert all(any(a <= have for a in c) for c in clauses), (rule.kind, text)
    assert secrets.trigram_query("[0-9a-f]{24,}") == frozenset()


def test_substring_dedup(spark, hard):
    periodic = hard
    got = {r.doc_id: r for r in debruijn.remove_repeats(periodic).collect()}
    words = {i: WORD.findall(t or "") for i, t in enumerate(HARD)}
    many = collections.Counter(tuple(w[j : j + 35]) for w in words.values() for j in range(len(w) - 34))
    for i, w in words.items():
        gone = {j + k for j in range(len(w) - 34) if many[tuple(w[j : j + 35])] > 1 for k in range(35)}
        assert (got[i].n_words, got[i].n_removed) == (len(w), len(gone)), i
        assert got[i].kept == " ".join(x for j, x in enumerate(w) if j not in gone)
    assert debruijn.remove_repeats(hard.limit(0)).count() == 0


def test_ngram_join_against_brute_force(spark, docs_of):
    rng = random.Random(9)
    group = []
    for _ in range(90):  # a large group around one text, some members beyond the limit
        w = BASE.split()[:120]
        for _ in range(rng.choice([0, 1, 1, 2, 4, 7])):
            w[rng.randrange(len(w))] = rng.choice(VOCAB)
        group.append(" ".join(w))
    texts = HARD + group
    sets = []
    for t in texts:
        w = [x.translate({c: c + 32 for c in range(65, 91)}) for x in WORD.findall(t or "")]
        sets.append({tuple(w[i : i + 5]) for i in range(len(w) - 4)} if len(w) >= 5 else ({tuple(w)} if w else set()))
    root = list(range(len(texts)))

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for i in range(len(texts)):
        for j in range(i):
            if sets[i] and sets[j] and 100 * len(sets[i] & sets[j]) >= 80 * len(sets[i] | sets[j]):
                a, b = find(i), find(j)
                root[max(a, b)] = min(a, b)
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in ngram_join.join_components(docs_of(texts)).collect()}
    assert got == {i: (len(s), find(i)) for i, s in enumerate(sets)}


def test_ngram_join_rows_that_share_an_id(spark):
    """Ids 5 (text A), 5 (text B), 6 (near A), 7 (near B), 9 (neither): the first four are one component."""
    rng = random.Random(77)
    a, b, c = ([f"w{rng.randrange(10**6)}" for _ in range(80)] for _ in range(3))
    rows = [(7, " ".join(b[:-1])), (5, " ".join(a)), (6, " ".join(a[1:])), (5, " ".join(b)), (9, " ".join(c)), (None, " ".join(a)), (5, " ".join(a))]
    got = ngram_join.join_components(spark.createDataFrame(rows, "doc_id bigint, text string")).collect()
    assert sorted((r.doc_id or -1, r.component_id) for r in got) == [(-1, None), (5, 5), (5, 5), (5, 5), (6, 5), (7, 5), (9, 9)]


def test_ngram_join_large_and_middling_groups(spark):
    """Groups of edited copies around the size from which a centre takes over, against brute force."""
    rng = random.Random(78)
    texts = []
    for size in (2, 31, 33, 90):
        base = [f"w{rng.randrange(10**6)}" for _ in range(rng.choice([60, 150]))]
        for _ in range(size):
            words = list(base)
            for _ in range(rng.choice([0, 1, 1, 2, 3, 4])):
                words[rng.randrange(len(words))] = f"w{rng.randrange(10**6)}"
            texts.append(" ".join(words[: len(words) - rng.choice([0, 0, 5])]))
    sets = [{tuple(w[i : i + 5]) for i in range(len(w) - 4)} for w in (t.split() for t in texts)]
    root = list(range(len(texts)))

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for i, x in enumerate(sets):
        for j in range(i):
            if 100 * len(x & sets[j]) >= 80 * len(x | sets[j]):
                p, q = find(i), find(j)
                root[max(p, q)] = min(p, q)
    got = ngram_join.join_components(spark.createDataFrame(list(enumerate(texts)), "doc_id bigint, text string")).collect()
    assert {r.doc_id: r.component_id for r in got} == {i: find(i) for i in range(len(texts))}


def test_ngram_join_edges(spark, hard):
    assert ngram_join.keep_one(hard.limit(0)).count() == 0
    assert ngram_join.keep_one(hard).columns == hard.columns


def test_lines(spark, docs_of):
    long = prose(40)
    near = long.rsplit(" ", 1)[0] + " changed"
    d = docs_of([None, "", f"{long}\nshort\n\nshort", f"{near}\nother", long])
    got = {r.doc_id: list(r._removed or []) for r in lines._with_removed(d, d).collect()}
    assert got == {0: [], 1: [], 2: [3], 3: [0], 4: [0]}
    kept = {r.doc_id: r.text for r in lines.dedup_documents(d).collect()}
    assert kept == {0: None, 1: "", 2: f"{long}\nshort\n", 3: "other"}
    assert lines.dedup_documents(d.limit(0)).count() == 0


def test_bpe_equals_the_library():
    from shapematch import _tokenizer_assets
    from tokenizers import Tokenizer

    path = _tokenizer_assets.path("word_bpe_49k.json")
    lib, vocab = Tokenizer.from_file(path), bpe.Vocabulary(open(path, encoding="utf-8").read())
    rng = random.Random(2)
    letters = "abcdefghijklmnopqrstuvwxyzABC' .éΣςİＡ \x1c\x85१½👍<|>&#　\t\n12"
    texts = [t or "" for t in HARD] + ["".join(rng.choice(letters) for _ in range(rng.randrange(60))) for _ in range(400)]
    texts += ["".join(rng.choice("abcdeinthgro") for _ in range(3000)), "in" * 2000, "the<|endoftext|>of <|startoftext|>x", "A" * 70000 + " b"]
    for t in texts:
        want = lib.encode(t, add_special_tokens=False).ids
        assert bpe.encode(t, vocab) == want
        n, ids, back = bpe.digest(t, vocab)
        assert (n, back) == (len(want), hashlib.sha256(lib.decode(want, skip_special_tokens=False).encode()).hexdigest())
    assert bpe.decode(bpe.encode("Hello, wörld", vocab), vocab, "text") == "hello , wörld "


def test_bpe_emits_before_the_end():
    from shapematch import _tokenizer_assets

    vocab = bpe.Vocabulary(open(_tokenizer_assets.path("word_bpe_49k.json"), encoding="utf-8").read())
    t, word = bpe.Transducer(vocab), "".join(random.Random(1).choice("abcdeinthgro") for _ in range(9000))
    out = []
    for i in range(0, len(word), 100):
        out += t.feed(word[i : i + 100])
        assert len(t.held) <= 4 * vocab.lookahead + 200
    assert len(out) > 500 and out + t.finish() == bpe.merge_all([*word[:-1], word[-1] + bpe.WORD_END], vocab.rank)


def test_mixing(spark, docs_of, saved):
    texts = [None, ""] + [prose(RNG.randrange(1, 900)) for _ in range(120)]
    folder = saved(docs_of(texts))
    a, b = (sorted(map(tuple, mixing.op3_mix_sources(spark, folder).collect())) for _ in range(2))
    assert a == b and len(a) == len(texts)
    taken = collections.defaultdict(int)
    for _doc, size, source_size, target, t in a:
        assert 0 <= t <= 3 * size
        taken[source_size, target] += t
    for (_, target), t in taken.items():
        assert abs(t - target) <= max(3 * mixing.BLOCK, 0.05 * target)
    assert abs(sum(k[1] for k in taken) - sum(r[1] for r in a)) < 1e-6
    mixed = mixing.mix_documents(docs_of(texts))
    words = collections.Counter()
    for r in mixed.collect():
        words[r.doc_id] += len(WORD.findall(r.text))
    assert words == {r[0]: r[4] for r in a if r[4]}


def test_mixing_levels(spark):
    rows = [("=a", "a", 10), ("=b", "b", 1000), ("~", None, 500)]
    got = {r.source: r.target for r in mixing.targets(spark.createDataFrame(rows, "key string, source string, size bigint")).collect()}
    assert got["a"] == 30 and got["b"] == pytest.approx(1480 * 2 / 5) and got[None] == pytest.approx(1480 * 3 / 5)


def test_permutation_is_one(spark):
    from pyspark.sql import functions as F

    for n in (1, 2, 3, 5, 31, 100, 1000):
        got = spark.range(n).select(mixing._permuted(F.col("id"), F.lit(n).cast("bigint"), F.lit("k"), F.lit(0).cast("bigint")).alias("x")).collect()
        assert sorted(r.x for r in got) == list(range(n))


def test_nearest(spark):
    rng = np.random.default_rng(1)
    v = rng.normal(size=(400, 8))
    v[300:360] = v[7]
    rows = [(i, x.tolist()) for i, x in enumerate(v)] + [(900, None), (901, [0.0] * 8), (902, [float("nan")] * 8), (903, [1.0] * 3), (20, v[20].tolist())]
    df = spark.createDataFrame(rows, "vec_id bigint, embedding array<double>")
    got = collections.defaultdict(list)
    for r in hnsw.nearest(df, df.filter("vec_id % 20 = 0")).collect():
        got[r.query_id].append((r.rank, r.vec_id, r.score))
    hit = 0
    for q in range(0, 400, 20):
        s = v @ v[q]
        s[q] = -np.inf
        want = np.lexsort((np.arange(400), -s))[:20].tolist()
        rows = sorted(got[q])
        assert [r[0] for r in rows] == list(range(1, 21))
        hit += len(set(want) & {r[1] for r in rows})
    assert hit >= 0.95 * 400 and set(got) == set(range(0, 400, 20))
    assert hnsw.nearest(df.limit(0), df.limit(0)).count() == 0


def test_quality(spark, docs_of):
    from shapematch.llm.quality_cnn import Network, pooled

    good, bad = [prose(50) for _ in range(40)], [prose(50).replace(" ", "### ") for _ in range(40)]
    docs = docs_of([None, ""] + good + bad)
    labels = spark.createDataFrame([(i, int(i < 42), 0) for i in range(2, 82)], "doc_id bigint, quality int, toxic int")
    scores = {r.doc_id: r.score for r in quality_cnn.score_documents(docs, quality_cnn.fit(docs, labels)).collect()}
    assert len(scores) == 82 and np.mean([(scores[i] >= 0.5) == (i < 42) for i in range(2, 82)]) > 0.95
    assert quality_cnn.score_documents(docs, quality_cnn.fit(docs, labels.limit(0))).filter("score <> 0.5").count() == 0
    net = Network()
    long = (prose(30000)).encode()
    for n in (0, 1, 511, 512, 28735, 28736, 28741, 28742, 28743, 60000):
        mean, top = pooled(long[:n], net, net.pairs())
        assert np.isfinite(mean).all() and (top >= mean - 1e-6).all()


def test_ledger(spark, docs_of, saved, tmp_path, duck):
    docs = docs_of([None, "", "a b c", "d e"])
    ledger = token_counts.Ledger(spark, str(tmp_path / "ledger"))
    words = {"words-1": token_counts.COUNTERS["words-1"]}
    assert ledger.totals().count() == 0
    assert ledger.commit("1", put=docs, versions=words) and not ledger.commit("1", put=docs, versions=words)
    assert sum(r.tokens for r in ledger.totals().collect()) == 5
    ledger.commit("2", put=docs_of(["x y z w"]), versions=words)
    ledger.commit("3", drop=docs.filter("doc_id = 3 or doc_id = 99"))
    ledger.commit("4", put=docs.limit(0), drop=docs.limit(0))
    assert sorted((r.source, r.docs, r.tokens) for r in ledger.totals().collect()) == [("s0", 2, 7), ("s1", 1, 0)]
    folder = saved(docs_of(HARD))
    cols, rows = duck(folder, token_counts.ORACLES["op7_token_counts"])
    got = {tuple(r[c] for c in cols) for r in token_counts.op7_token_counts(spark, folder).collect()}
    assert got == set(rows)
