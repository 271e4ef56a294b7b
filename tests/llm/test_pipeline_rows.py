"""The rows of the whole pipeline: the first three stages by brute force, the mix as tested on its own, the encoding by the plain encoder."""

import re

import corpus_pipeline
from shapematch.llm import bpe, lines, mixing
from test_lines import brute, edited, phrase

SHAPE = "doc_id bigint, text string, lang string, source string, n_chars bigint"


def frame(spark, texts):
    return spark.createDataFrame([(i, t, "en", f"s{i % 2}", len(t)) for i, t in texts.items()], SHAPE)


def test_rows_of_run(spark, saved):
    from shapematch import _tokenizer_assets

    shared, twice = phrase(30), phrase(80)
    texts = dict(enumerate([f"{phrase(60)}\n{shared}", f"{edited(shared)}\n{phrase(55)}", phrase(20), phrase(60).replace(" ", "### "), twice]))
    half = twice.split()
    texts[5] = " ".join(half[:40]) + "\n" + " ".join(half[40:])
    texts |= {i: f"{phrase(40)}\n{phrase(25)}" for i in range(6, 10)}
    texts[10] = texts[7]
    kept = {i: t for i, t in texts.items() if i not in (2, 3)}  # too short; junk
    gone = dict(zip(kept, brute(list(kept.values())).values(), strict=True))
    assert {i for i, x in gone.items() if x} == {1, 10}
    kept = {i: "\n".join(x for no, x in enumerate(t.split("\n")) if no not in gone[i]) for i, t in kept.items()}
    kept = {i: t for i, t in kept.items() if re.search(lines.WORD, t)}
    grams = {i: {tuple(w[j : j + 5]) for j in range(len(w) - 4)} for i, w in ((i, t.split()) for i, t in kept.items())}
    near = {b for a in kept for b in kept if a < b and 100 * len(grams[a] & grams[b]) >= 80 * len(grams[a] | grams[b])}
    assert near == {5}
    kept = {i: t for i, t in kept.items() if i not in near}
    vocab = bpe.Vocabulary(open(_tokenizer_assets.path("word_bpe_49k.json"), encoding="utf-8").read())
    want = sorted((r.doc_id, bpe.encode(r.text, vocab)) for r in mixing.mix_documents(frame(spark, kept)).collect())
    got = sorted((r.doc_id, list(r.token_ids)) for r in corpus_pipeline.run(spark, saved(frame(spark, texts))).collect())
    assert want and got == want
