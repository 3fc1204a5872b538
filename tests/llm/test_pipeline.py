"""The pipeline, stage by stage, against brute force on each stage's own input."""

import hashlib

import numpy as np
import pytest
from test_text_operators import ODD, contaminated, jaccard, words

COLUMNS = ["doc_id", "text", "lang", "source", "n_chars"]


def without_repeats(rows, window=50):
    """Texts after substring dedup: what loses a passage is joined by single spaces."""
    first = {}
    for i, t in rows:
        w = words(t)
        for k in range(len(w) - window + 1):
            q = tuple(w[k : k + window])
            first[q] = min(first.get(q, i), i)
    out = []
    for i, t in rows:
        w = words(t)
        gone = np.zeros(len(w), bool)
        for k in range(len(w) - window + 1):
            if first[tuple(w[k : k + window])] < i:
                gone[k : k + window] = True
        out.append((i, b" ".join(x for x, g in zip(w, gone, strict=True) if not g).decode() if gone.any() else t))
    return out


def pairs(df):
    return [(r["doc_id"], r["text"]) for r in df.select("doc_id", "text").collect()]


@pytest.mark.parametrize("sf", ["sf0.001", "sf0.01"])
def test_stages(spark, sf):
    from planreuse import _tokenizer_assets
    import sentencepiece

    import corpus_pipeline as p
    from planreuse.llm.store import written

    d = f"/root/testdata/{sf}"
    docs = spark.read.parquet(f"{d}/documents.parquet")
    step, stages = docs, dict(p.STAGES)
    assert [n for n, _ in p.STAGES] == ["toxicity", "near_duplicates", "substring_dedup", "decontamination", "sentencepiece"]

    labels = {r["doc_id"]: r["toxic"] for r in spark.read.parquet(f"{d}/labels.parquet").collect()}
    before, step = pairs(step), written(stages["toxicity"](spark, step, d))
    assert step.columns == COLUMNS and set(pairs(step)) <= set(before)
    kept = {i for i, _ in pairs(step)}
    bad, good = ([i for i, _ in before if labels.get(i) == y] for y in (1, 0))
    assert sum(i in kept for i in good) >= 0.98 * len(good)
    if sf != "sf0.001":  # which has nine toxic documents to learn from
        assert sum(i in kept for i in bad) <= 0.2 * len(bad)

    before, step = pairs(step), written(stages["near_duplicates"](spark, step, d))
    of = jaccard(before, 5, 80)
    assert step.columns == COLUMNS and sorted(pairs(step)) == sorted((i, t) for i, t in before if of[i][1] == i)

    before, step = pairs(step), written(stages["substring_dedup"](spark, step, d))
    assert step.columns == COLUMNS and sorted(pairs(step)) == sorted(without_repeats(before))
    was = dict(before)
    assert all(r["n_chars"] == len(r["text"]) for r in step.collect() if r["text"] != was[r["doc_id"]])

    items = [(r["item_id"], r["text"]) for r in spark.read.parquet(f"{d}/benchmark.parquet").collect()]
    before, step = pairs(step), written(stages["decontamination"](spark, step, d))
    of = contaminated(before, items)
    assert step.columns == COLUMNS and sorted(pairs(step)) == sorted((i, t) for i, t in before if not of[i][4])

    before, last = pairs(step), stages["sentencepiece"](spark, step, d).collect()
    sp = sentencepiece.SentencePieceProcessor(model_file=_tokenizer_assets.path("piece_bpe_32k.model"))
    want = []
    for i, t in before:
        ids = sp.encode(t or "", add_bos=True, add_eos=True)
        want.append((i, len(ids), hashlib.sha256(np.array(ids, "<u4").tobytes()).hexdigest()))
    assert sorted((r["doc_id"], r["n_tokens"], r["ids_sha256"]) for r in last) == sorted(want)
    if sf == "sf0.001":
        assert sorted(r["doc_id"] for r in p.run(spark, d).collect()) == sorted(i for i, _ in before)


def test_odd_rows(spark):
    """Nulls, empty and long texts, ties, ids with several texts, extra columns and empty tables through every stage."""
    import corpus_pipeline as p

    d = "/root/testdata/sf0.001"
    base = " ".join(f"x{i}" for i in range(80))
    rows = [*ODD, (20, base), (21, base), (21, "another text of the same id"), (22, None), (23, "")]
    docs = spark.createDataFrame([(i, t, "en", None, None, 1, "z") for i, t in rows], "doc_id long, text string, lang string, source string, n_chars long, sig int, own string")
    stages = dict(p.STAGES)
    for name, f in p.STAGES:
        assert f(spark, docs.limit(0), d).count() == 0
        out = f(spark, docs, d)
        assert name == "sentencepiece" or out.columns == COLUMNS
        assert sum(r["doc_id"] is None for r in out.select("doc_id").collect()) == 1
    got = sorted(pairs(stages["near_duplicates"](spark, docs, d)), key=str)
    gone = [(4, "a b c d e f g"), (7, next(t for i, t in ODD if i == 7)), (21, base)]
    assert got == sorted((r for r in rows if r not in gone), key=str)
    for name in ("toxicity", "decontamination"):
        assert sorted(pairs(stages[name](spark, docs, d)), key=str) == sorted(rows, key=str)
