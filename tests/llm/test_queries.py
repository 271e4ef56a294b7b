"""The registered queries themselves against brute force on small tables, and hard cases of the operators."""

import collections
import hashlib
import random
import re
import zlib

import numpy as np
import pytest
from pyspark.sql import functions as F

from shapematch.llm import bpe, debruijn, hnsw, mixing, ngram_join, quality_cnn, rules, secrets, token_counts

RNG = random.Random(41)
VOCAB = ["".join(RNG.choice("abcdefghijklmnop") for _ in range(RNG.randrange(2, 9))) for _ in range(300)]
WORD = re.compile(r"[^\x20\x09-\x0D]+")
SHAPE = "doc_id bigint, text string, lang string, source string, n_chars bigint"


def prose(n):
    return " ".join(RNG.choice(VOCAB) for _ in range(n))


def frame(spark, rows):
    return spark.createDataFrame([(i, t, "en", f"s{(i or 0) % 3}", None if t is None else len(t)) for i, t in rows], SHAPE)


def sha(text):
    return hashlib.sha256(text.encode()).hexdigest()


PASSAGE = prose(50)
ROWS = [(i, f"{prose(RNG.randrange(0, 80))} {PASSAGE if i % 4 == 0 else ''} {prose(20)}") for i in range(1, 24)]
ROWS += [(24, None), (25, ""), (26, " \n"), (None, prose(60)), (None, f"{PASSAGE} {prose(9)}"), (30, ROWS[2][1]), (30, prose(70)), (31, "one " * 120), (32, "Ärger ist 👍 " * 30)]


def repeats(rows, span=35):
    words = [WORD.findall(t or "") for _, t in rows]
    many = collections.Counter(tuple(w[j : j + span]) for w in words for j in range(len(w) - span + 1))
    out = []
    for w in words:
        gone = {j + k for j in range(len(w) - span + 1) if many[tuple(w[j : j + span])] > 1 for k in range(span)}
        out.append((len(w), len(gone), sha(" ".join(x for j, x in enumerate(w) if j not in gone))))
    return out


def test_op4_with_null_and_repeated_ids(spark, saved):
    folder = saved(frame(spark, ROWS))
    got = sorted((r.doc_id or -1, r.n_words, r.n_removed, r.kept_sha256) for r in debruijn.op4_substring_dedup(spark, folder).collect())
    assert got == sorted((i or -1, *x) for (i, _), x in zip(ROWS, repeats(ROWS), strict=True))


def test_op4_long_runs_and_equal_rows(spark, saved, monkeypatch):
    """Runs of one word longer than a path may be, and a row that comes many times."""
    monkeypatch.setattr(debruijn, "LONGEST", 64)
    rows = [(1, "a " * 500), (2, "a " * 300 + "b " * 200), (3, "c " * 34), (4, prose(90))] + [(5, prose(5) + " x" * 400)] * 1
    rows += [(6, ROWS[3][1])] * 40
    words = debruijn.remove_repeats(frame(spark, rows).repartition(1)).collect()
    got = sorted((r.doc_id, r.n_words, r.n_removed, sha(r.kept)) for r in words)
    assert got == sorted((i, *x) for (i, _), x in zip(rows, repeats(rows), strict=True))


def test_op8_against_the_library(spark, saved):
    from shapematch import _tokenizer_assets
    from tokenizers import Tokenizer

    tok = Tokenizer.from_file(_tokenizer_assets.path("word_bpe_49k.json"))
    tok.no_truncation()
    tok.no_padding()
    got = sorted((r.doc_id or -1, r.n_tokens, r.ids_sha256, r.decoded_sha256) for r in bpe.op8_bpe_round_trip(spark, saved(frame(spark, ROWS))).collect())
    want = []
    for i, t in ROWS:
        ids = tok.encode(t or "", add_special_tokens=False).ids
        want.append((i or -1, len(ids), sha(" ".join(map(str, ids))), sha(tok.decode(ids, skip_special_tokens=False))))
    assert got == sorted(want)


def test_op10_query(spark, saved):
    base = prose(70).split()
    rows = ROWS + [(40 + k, " ".join(base[:k] + ["new"] + base[k:])) for k in range(0, 60, 20)] + [(50, " ".join(base).upper()), (51, "a b"), (52, "A  b")]
    sets = []
    for _, t in rows:
        w = [x.translate({c: c + 32 for c in range(65, 91)}) for x in WORD.findall(t or "")]
        sets.append({tuple(w[i : i + 5]) for i in range(len(w) - 4)} if len(w) >= 5 else ({tuple(w)} if w else set()))
    root = list(range(len(rows)))

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    def join(x, y):
        root[find(x)] = find(y)

    for x in range(len(rows)):
        for y in range(x):
            same = rows[x][0] is not None and rows[x][0] == rows[y][0]
            near = sets[x] and sets[y] and None not in (rows[x][0], rows[y][0]) and 100 * len(sets[x] & sets[y]) >= 80 * len(sets[x] | sets[y])
            if same or near:
                join(x, y)
    least = {}
    for x, (i, _) in enumerate(rows):
        if i is not None:
            least[find(x)] = min(least.get(find(x), i), i)
    want = sorted((i or -1, len(s), least.get(find(x), -1) if i is not None else -1) for x, ((i, _), s) in enumerate(zip(rows, sets, strict=True)))
    got = sorted((r.doc_id or -1, r.n_shingles, -1 if r.component_id is None else r.component_id) for r in ngram_join.op10_ngram_jaccard_join(spark, saved(frame(spark, rows))).collect())
    assert got == want


def test_op2_recall_and_order(spark, saved):
    """Every query's result against all vectors: recall, exact scores, order, and vectors that take no part."""
    rng = np.random.default_rng(6)
    middle = rng.normal(size=(6, 24))
    x = middle[rng.integers(0, 6, 1500)] + 0.6 * rng.normal(size=(1500, 24))
    rows = [(i, v.tolist()) for i, v in enumerate(x)]
    rows += [(2000, None), (2020, [0.0] * 24), (2040, [float("nan")] * 24), (2060, [1.0] * 23 + [None])] + [(3000 + k, x[20].tolist()) for k in range(60)]
    rows += [(4000, [1.0, 2.0]), (4020, [3.0, -1.0])]
    df = spark.createDataFrame(rows, "vec_id bigint, embedding array<double>")
    got = {}
    for r in hnsw.op2_nearest_vectors(spark, saved(df, "embeddings")).collect():
        got.setdefault(r.query_id, []).append((r.rank, r.vec_id, r.score))
    full = {i: np.array(v) for i, v in rows if v is not None and len(v) == 24 and None not in v and np.isfinite(v).all() and any(v)}
    ids = np.array(sorted(full))
    table = np.array([full[i] for i in ids])
    assert set(got) == {i for i in full if i % 20 == 0} | {4000, 4020}
    assert [x[1:] for x in got[4000]] == [(4020, 1.0)]
    hits = total = 0
    for i in (i for i in got if i < 4000):
        found = sorted(got[i])
        assert [k for k, _, _ in found] == list(range(1, 21)) and i not in [v for _, v, _ in found]
        assert found == sorted(found, key=lambda f: (-f[2], f[1]))
        scores = table @ full[i]
        assert all(abs(s - full[v] @ full[i]) < 1e-9 for _, v, s in found)
        best = [v for _, v in sorted((-s, v) for s, v in zip(scores, ids, strict=True) if v != i)[:20]]
        hits += len(set(best) & {v for _, v, _ in found})
        total += 20
    assert hits / total >= 0.9


def test_op1_query(spark, saved):
    """One row per document, the fold rule, whole scores and verdicts; labels of held-out rows are not read."""
    rows = [(i, prose(60) if i % 2 else "".join(RNG.choice("#$%&*x ") for _ in range(300))) for i in range(160)] + [(900, None), (901, "")]
    folder = saved(frame(spark, rows))
    label = lambda i: int(i % 2)
    held = {i: zlib.crc32(str(i).encode()) % 3 == 1 for i, _ in rows}
    shape = "doc_id bigint, quality int, toxic int"
    runs = []
    for wrong in (False, True):  # turned labels of held-out rows change nothing
        given = [(i, label(i) ^ int(wrong and held[i]), 0) for i, _ in rows if i < 900]
        saved(spark.createDataFrame(given, shape), "labels")
        runs.append(sorted((r.doc_id, r.held_out, r.score, r.predicted) for r in quality_cnn.op1_quality_classifier(spark, folder).collect()))
    assert runs[0] == runs[1]
    assert [(i, h) for i, h, _, _ in runs[0]] == [(i, held[i]) for i, _ in rows]
    assert all(0 <= s <= 1 and p == int(s >= 0.5) for _, _, s, p in runs[0])
    out = [(p, label(i)) for i, h, _, p in runs[0] if h and i < 900]
    assert np.mean([p == y for p, y in out]) > 0.9


def test_op3_targets(spark, saved):
    """Sizes, targets by the rule, no document beyond three times its size, taken words near the targets, reruns equal."""
    rows = [(i, prose(RNG.randrange(1, 120))) for i in range(1, 150)] + [(200, None), (201, "")]
    df = frame(spark, rows).withColumn("source", F.when(F.col("doc_id") > 140, None).otherwise(F.col("source")))
    folder = saved(df)
    got = sorted(tuple(r) for r in mixing.op3_mix_sources(spark, folder).select("doc_id", "size", "source_size", "target", "taken").collect())
    assert got == sorted(tuple(r) for r in mixing.op3_mix_sources(spark, folder).select("doc_id", "size", "source_size", "target", "taken").collect())
    source = {r.doc_id: r.source for r in df.collect()}
    size = {i: len(WORD.findall(t or "")) for i, t in rows}
    names = ["s0", "s1", "s2", None]
    weight = dict(zip(names, (1, 2, 3, 1), strict=True))
    total = {s: sum(n for i, n in size.items() if source[i] == s) for s in names}
    target, free, left = {}, set(names), float(sum(total.values()))
    while True:
        share = {s: left * weight[s] / sum(weight[x] for x in free) for s in free}
        over = {s for s in free if share[s] > 3 * total[s]}
        if not over:
            target |= share
            break
        for s in over:
            target[s] = 3.0 * total[s]
            left -= target[s]
        free -= over
    taken = collections.Counter()
    for i, n, whole, goal, took in got:
        assert n == size[i] and whole == total[source[i]] and goal == pytest.approx(target[source[i]]) and 0 <= took <= 3 * n
        taken[source[i]] += took
    for s in names:
        assert abs(taken[s] - target[s]) <= 0.1 * target[s] + 60


def test_op6_very_long_texts(spark, saved):
    """A megabyte of hex runs, a long header that recursion could not follow, and spans in order."""
    runs = " ".join("0123456789abcdef" * 2 for _ in range(30_000))
    header = "-----BEGIN " + "A " * 20_000 + "PRIVATE KEY-----"
    rows = [(1, runs), (2, header), (3, "-----BEGIN RSA PRIVATE KEY----- x"), (4, "eyJ" * 40_000), (5, None)]
    got = {r.doc_id: r for r in secrets.op6_secret_scan(spark, saved(frame(spark, rows))).collect()}
    assert got[1].n_hex == 30_000
    line = ",".join(f"hex:{33 * k}:{33 * k + 32}" for k in range(30_000))
    assert got[1].base_sha256 == sha(line) and got[1].spans == line
    assert got[2].spans == f"private_key:0:{len(header)}" and got[3].spans == "private_key:0:31"
    assert got[4].spans == "" and got[5].spans == "" and got[5].base_sha256 == sha("")


def test_op6_columns_of_any_name_stay(spark):
    df = spark.createDataFrame([(1, "AKIA" + "B" * 16, "mine", 2), (None, "AKIA" + "B" * 16, "x", 3)], "doc_id bigint, text string, _hit string, _kinds int").withColumn("hit", F.lit(7))
    got = secrets.scan(df).select("row.*", "found.access").collect()
    assert sorted((r._hit, r._kinds, r.hit, len(r.access)) for r in got) == [("mine", 2, 7, 1), ("x", 3, 7, 1)]


def test_op5_limits_are_learned(spark):
    """The same text is clean where its kind is common and an outlier where it is not; hardly any clean text goes."""
    plain = [(i, prose(80), "en", "prose") for i in range(300)]
    code = [(1000 + i, " ".join(f"${w}" if k % 3 else w for k, w in enumerate(prose(80).split())), "en", "code") for i in range(300)]
    odd = [(5000, code[0][1], "en", "prose"), (5001, "x" * 400 + " " + prose(80), "en", "prose"), (5002, " ".join(["漢字" * 60] * 60), "zh", None)]
    df = spark.createDataFrame([(i, t, a, s, len(t)) for i, t, a, s in plain + code + odd], "doc_id bigint, text string, lang string, source string, n_chars bigint")
    kept = {r.doc_id for r in rules.filter_documents(df).collect()}
    assert 5000 not in kept and len(kept & set(range(300))) >= 297 and len(kept & set(range(1000, 1300))) >= 297


def test_op7_late_writers_and_compaction(spark, docs_of, tmp_path):
    """A batch that finds its number taken works its entries out anew; compaction changes no total."""
    words = {"words-1": token_counts.COUNTERS["words-1"]}
    path = str(tmp_path / "ledger")
    first, second = token_counts.Ledger(spark, path), token_counts.Ledger(spark, path)
    first.commit("a", put=docs_of(["one two", "three"]), versions=words)
    stale, tried = second.log(), []

    def late(real=token_counts.Ledger.log):
        tried.append(1)
        return stale if len(tried) == 1 else real(second)

    second.log = late
    first.commit("b", put=docs_of(["one two three four"]), versions=words)
    assert second.commit("c", put=docs_of(["one"]), versions=words) and len(tried) == 2
    total = lambda: sorted((r.source, r.docs, r.tokens) for r in first.totals().collect())
    assert total() == [("s0", 1, 1), ("s1", 1, 1)]
    assert first.compact() and total() == [("s0", 1, 1), ("s1", 1, 1)] and first.batches() == ["a", "b", "c"]
    assert not first.commit("b", put=docs_of(["x"]), versions=words)
    first.commit("d", drop=docs_of(["x"]))
    assert total() == [("s1", 1, 1)]


def test_op7_ties_and_repeated_rows(spark, docs_of, tmp_path):
    words = {"words-1": token_counts.COUNTERS["words-1"]}
    df = docs_of(["b c d"])
    ledger = token_counts.Ledger(spark, str(tmp_path / "ledger"))
    ledger.commit("1", put=df.union(df).union(docs_of(["a"])).union(docs_of([None])), versions=words)
    assert [(r.docs, r.tokens) for r in ledger.totals().collect()] == [(1, 3)]


def test_empty_tables_as_queries(spark, saved):
    folder = saved(frame(spark, [(1, "a")]).limit(0))
    saved(spark.createDataFrame([], "doc_id bigint, quality int, toxic int"), "labels")
    saved(spark.createDataFrame([], "vec_id bigint, embedding array<float>"), "embeddings")
    for f in (mixing.op3_mix_sources, debruijn.op4_substring_dedup, rules.op5_adaptive_rules, secrets.op6_secret_scan, bpe.op8_bpe_round_trip, ngram_join.op10_ngram_jaccard_join):
        assert f(spark, folder).count() == 0, f.__name__
    assert quality_cnn.op1_quality_classifier(spark, folder).count() == 0 and hnsw.op2_nearest_vectors(spark, folder).count() == 0
