"""Operators on texts against brute force, on whole tables and on odd rows."""

import hashlib
import random
import re
from collections import defaultdict

import numpy as np
import pytest

SF = "/root/testdata/sf0.001"
LONG = " ".join(f"w{i}" for i in range(30_000))
ODD = [(1, "a b c d e f g"), (2, ""), (3, None), (4, "a b c d e f g"), (5, LONG), (6, "  \n\t "), (None, "a b c d e f g"), (7, LONG + " tail"), (8, "x"), (8, "x"), (9, "É é Ünï\x1fcode ▁ mark  two"), (10, " lead and trail ")]


@pytest.fixture(scope="module")
def odd(spark):
    # columns whose names the operators use inside
    return spark.createDataFrame([(i, t, "x", 1, "y", 2, 3) for i, t in ODD], "doc_id long, text string, id string, n int, sig string, words int, anchor int").repartition(3)


@pytest.fixture(scope="module")
def docs(spark):
    return spark.read.parquet(f"{SF}/documents.parquet")


def components(ids, linked):
    parent = {i: i for i in ids}

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for a, b in linked:
        x, y = find(a), find(b)
        parent[max(x, y)] = min(x, y)
    return {i: find(i) for i in ids}


def words(t):
    return (t or "").encode().split()


# --- substring dedup -------------------------------------------------------------------------


def removed(rows, window):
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
        kept = [x for x, g in zip(w, gone, strict=True) if not g]
        out.append((i, len(w), int(gone.sum()), hashlib.sha256(b" ".join(kept)).hexdigest()))
    return sorted(out)


@pytest.mark.parametrize("group_rows", [32_768, 1])
def test_substring_dedup(spark, docs, group_rows):
    from planreuse.llm.substring_dedup import remove_repeats

    rows = [(r["doc_id"], r["text"]) for r in docs.select("doc_id", "text").collect()]
    got = [(r["doc_id"], r["n_words"], r["n_removed"], r["kept_sha256"]) for r in remove_repeats(docs, group_rows=group_rows).collect()]
    assert sorted(got) == removed(rows, 50)


def test_substring_dedup_odd_rows(spark, odd):
    from planreuse.llm.substring_dedup import remove_repeats

    got = [(r["doc_id"], r["n_words"], r["n_removed"], r["kept_sha256"]) for r in remove_repeats(odd).collect()]
    assert sorted(x for x in got if x[0] is not None) == removed([r for r in ODD if r[0] is not None], 50)
    assert [x[2] for x in got if x[0] is None] == [0]
    assert remove_repeats(odd.limit(0)).count() == 0


@pytest.mark.parametrize("group_rows", [32_768, 3])
def test_substring_dedup_repeated_ids(spark, group_rows):
    """Copies, overlapping passages in any order of ids, an id with several texts, and words that repeat within a document."""
    from planreuse.llm.substring_dedup import remove_repeats

    rng = random.Random(8)
    pool = [f"w{i}" for i in range(400)]
    passages = [[rng.choice(pool) for _ in range(rng.randint(20, 60))] for _ in range(12)] + [["la"] * 40, ["a", "b"] * 20]
    rows = []
    for i in range(150):
        w = []
        for _ in range(rng.randint(0, 4)):
            p = rng.choice(passages)
            a = rng.randint(0, len(p) // 2)
            w += p[a : rng.randint(a, len(p))] + [rng.choice(pool) for _ in range(rng.randint(0, 8))]
        rows.append((rng.randint(0, 100), (" " if i % 3 else "\n\t ").join(w)))
    rows += rows[:20] + [(7, " ".join(passages[0] + passages[1])), (7, " ".join(passages[2])), (50, " ".join(passages[2] + passages[0]))]
    got = [(r["doc_id"], r["n_words"], r["n_removed"], r["kept_sha256"]) for r in remove_repeats(spark.createDataFrame(rows, "doc_id long, text string").repartition(5), window=14, group_rows=group_rows).collect()]
    assert sorted(got) == removed(rows, 14)


# --- pieces ----------------------------------------------------------------------------------


def test_sentencepiece_equals_library(spark, docs, odd):
    from planreuse import _tokenizer_assets
    import sentencepiece

    from planreuse.llm.sentence_pieces import encode_documents

    file = _tokenizer_assets.path("piece_bpe_32k.model")
    sp = sentencepiece.SentencePieceProcessor(model_file=file)
    for df in (docs, odd):
        texts = defaultdict(list)
        for r in df.select("doc_id", "text").collect():
            texts[r["doc_id"]].append(r["text"] or "")
        for r in encode_documents(df, file).collect():
            ids = np.frombuffer(r["ids"], "<u4").tolist()
            assert any(ids == sp.encode(t, add_bos=True, add_eos=True) and r["decoded"] == sp.decode(ids) for t in texts[r["doc_id"]])
            assert r["n_tokens"] == len(ids)
    assert encode_documents(odd.limit(0), file).count() == 0


def test_longest_match_counts():
    from planreuse.llm.piece_lengths import Automaton

    def brute(word, heads, tails):
        at = n = 0
        begin = True
        while at < len(word):
            for e in range(len(word), at - begin, -1):
                if word[at:e] in (heads if begin else tails):
                    break
            else:
                return 1
            at, n, begin = e, n + 1, False
        return n

    rng = random.Random(1)
    for _ in range(400):
        heads, tails = ({bytes(rng.choices(b"abc", k=rng.randint(1, 5))) for _ in range(rng.randint(1, 8))} for _ in range(2))
        heads |= {b""} if rng.random() < 0.5 else set()
        a = Automaton(heads, tails)
        for _ in range(20):
            w = bytes(rng.choices(b"abc", k=rng.randint(0, 12)))
            assert a.count(w) == brute(w, heads, tails)


def test_token_count_query_equals_brute_force(spark, docs):
    """Greedy longest match piece by piece over every word of the whole table."""
    import __spark_entry__
    from planreuse import _tokenizer_assets

    from planreuse.llm.piece_lengths import vocabulary

    heads, tails = map(set, vocabulary(_tokenizer_assets.path("byte_bpe_50k.json")))
    known = {}

    def pieces(word):
        if word not in known:
            at, n, begin = 0, 0, True
            while at < len(word) or begin:
                e = next((e for e in range(min(len(word), at + 200), at - begin, -1) if word[at:e] in (heads if begin else tails)), None)
                if e is None:
                    n = 1
                    break
                at, n, begin = e, n + 1, False
            known[word] = n
        return known[word]

    want = []
    for r in docs.select("doc_id", "text").collect():
        each = [pieces(w) for w in words(r["text"])]
        want.append((r["doc_id"], len(each), sum(each), max(each, default=0)))
    got = [(r["doc_id"], r["n_words"], r["n_tokens"], r["longest_word_tokens"]) for r in __spark_entry__.queries()["op2_token_counts"](spark, SF).collect()]
    assert sorted(got) == sorted(want)


def test_token_counts_odd_rows(spark, odd):
    from planreuse import _tokenizer_assets

    from planreuse.llm.piece_lengths import count_tokens

    got = {r["doc_id"]: r for r in count_tokens(odd, _tokenizer_assets.path("byte_bpe_50k.json")).collect()}
    assert (got[2]["n_words"], got[2]["n_tokens"], got[3]["n_tokens"], got[6]["n_words"]) == (0, 0, 0, 0)
    assert got[5]["n_words"] == 30_000 and got[5]["n_tokens"] >= 30_000


# --- Jaccard join ----------------------------------------------------------------------------


def shingles(t, k):
    w = (t or "").encode().lower().split()
    return {tuple(w[i : i + k]) for i in range(len(w) - k + 1)} or ({tuple(w)} if w else set())


def jaccard(rows, k, percent):
    s = {i: shingles(t, k) for i, t in rows}
    ids = [i for i in s if s[i]]
    links = []
    for p, a in enumerate(ids):
        for b in ids[p + 1 :]:
            if 100 * min(len(s[a]), len(s[b])) >= percent * max(len(s[a]), len(s[b])):
                both = len(s[a] & s[b])
                if 100 * both >= percent * (len(s[a]) + len(s[b]) - both):
                    links.append((a, b))
    c = components(s, links)
    return {i: (len(s[i]), c[i]) for i in s}


@pytest.mark.parametrize("options", [{}, {"common_over": 1, "block": 1}])
def test_jaccard_components(spark, options):
    from planreuse.llm.jaccard_join import jaccard_components

    rng = random.Random(4)
    base = [f"t{rng.randint(0, 400)}" for _ in range(60)]
    rows = []
    for i in range(120):  # a dense group around the threshold, and a passage that others share
        w = list(base)
        for _ in range(rng.randint(0, 4)):
            w[rng.randrange(60)] = f"u{rng.randint(0, 10**6)}"
        rows.append((i, " ".join(w)))
    rows += [(200 + i, " ".join([*base[:30], *(f"v{rng.randint(0, 10**6)}" for _ in range(40))])) for i in range(60)]
    rows += [(i + 1000, t) for i, t in ODD if i is not None and i != 8] + [(1, rows[1][1])]
    df = spark.createDataFrame([*rows, (None, "a b c d e f g")], "doc_id long, text string")
    want = jaccard(rows, 4, 85)
    got = jaccard_components(df, **options).collect()
    assert len(got) == len(rows) + 1
    assert all((r["n_shingles"], r["component_id"]) == want[r["doc_id"]] for r in got if r["doc_id"] is not None)
    assert [r["component_id"] for r in got if r["doc_id"] is None] == [None]


def test_jaccard_sends_few_sets(spark, monkeypatch):
    """Pairs of long texts that share a passage are told apart by bitmaps; only pairs near the threshold have their sets sent."""
    from planreuse.llm import jaccard_join

    rng = random.Random(5)
    passage = [f"p{i}" for i in range(150)]
    rows = [(i, " ".join([*passage, *(f"v{rng.randint(0, 10**9)}" for _ in range(1200))])) for i in range(40)]
    rows += [(100 + i, " ".join([*rows[i][1].split(" ")[: -50 * (i % 5 + 1)], *(f"w{rng.randint(0, 10**9)}" for _ in range(50 * (i % 5 + 1)))])) for i in range(20)]
    sent = []
    verify = jaccard_join._verify

    def counted(pairs, *args):
        sent.append((pairs.count(), pairs.select("a", "b").distinct().count()))
        return verify(pairs, *args)

    monkeypatch.setattr(jaccard_join, "_verify", counted)
    got = jaccard_join.jaccard_components(spark.createDataFrame([*rows, *rows[:3]], "doc_id long, text string")).collect()
    want = jaccard(rows, 4, 85)
    assert len(got) == 63 and all((r["n_shingles"], r["component_id"]) == want[r["doc_id"]] for r in got)
    assert len({want[i][1] for i, _ in rows}) < 60
    assert sent[-1][0] == sent[-1][1] <= 40  # of 1,762


def test_jaccard_bitmaps_bound():
    """The bound from bitmaps never falls below what two sets share, whatever their sizes, and is exact for equal sets."""
    import numpy as np

    from planreuse.llm.jaccard_join import bitmap, most_shared

    rng = np.random.default_rng(6)
    for _ in range(300):
        a = np.unique(rng.integers(0, 2**64, rng.integers(1, 700), dtype=np.uint64))
        b = np.unique(np.r_[rng.choice(a, rng.integers(0, len(a) + 1)), rng.integers(0, 2**64, rng.integers(1, 700), dtype=np.uint64)])
        got = most_shared(bitmap(a), len(a), bitmap(b), len(b))
        assert len(np.intersect1d(a, b)) <= got <= min(len(a), len(b)) and got == most_shared(bitmap(b), len(b), bitmap(a), len(a))
        assert most_shared(bitmap(a), len(a), bitmap(a), len(a)) == len(a)
    x, y = (np.unique(rng.integers(0, 2**64, 2000, dtype=np.uint64)) for _ in range(2))
    assert 100 * (s := most_shared(bitmap(x), len(x), bitmap(y), len(y))) < 85 * (len(x) + len(y) - s)


def test_jaccard_repeated_ids(spark):
    """Rows that share an id but not a text are documents of their own."""
    from planreuse.llm.jaccard_join import jaccard_components

    text = [" ".join(f"{c}{i}" for i in range(60)) for c in "abc"]
    rows = [(5, text[0]), (5, text[1]), (7, text[0] + " x"), (8, text[1] + " y"), (9, text[2]), (9, text[2])]
    got = sorted((r["doc_id"], r["n_shingles"], r["component_id"]) for r in jaccard_components(spark.createDataFrame(rows, "doc_id long, text string")).collect())
    assert got == [(5, 57, 5), (5, 57, 5), (7, 58, 5), (8, 58, 5), (9, 57, 9), (9, 57, 9)]


def test_jaccard_empty(spark, odd):
    from planreuse.llm.jaccard_join import jaccard_components

    assert jaccard_components(odd.limit(0)).count() == 0


# --- decontamination -------------------------------------------------------------------------

ITEM = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")
LOWER = str.maketrans({chr(65 + i): chr(97 + i) for i in range(26)})


def item_words(t):
    return ITEM.findall((t or "").translate(LOWER))


def contaminated(docs, items):
    wins = defaultdict(set)
    for i, t in items:
        w = item_words(t)
        n = min(13, len(w))
        for k in range(len(w) - n + 1 if n else 0):
            wins[tuple(w[k : k + n])].add(str(i))
    sizes = {len(k) for k in wins}
    out = {}
    for i, t in docs:
        w, hit, own = item_words(t), set(), set()
        for z in sizes:
            for k in range(len(w) - z + 1):
                if found := wins.get(tuple(w[k : k + z])):
                    hit.update(range(k, k + z))
                    own |= found
        out[i] = (len(w), len(hit), len(own), hashlib.sha256(",".join(sorted(own)).encode()).hexdigest(), len(hit) > 0 and 20 * len(hit) >= len(w))
    return out


@pytest.mark.parametrize("most_bits", [27, 6])
def test_decontamination(spark, docs, most_bits):
    from planreuse.llm.decontaminate import contamination

    items = [(r["item_id"], r["text"]) for r in spark.read.parquet(f"{SF}/benchmark.parquet").collect()] + [(900, "A short Item"), (901, ""), (902, None), (903, "a short item"), (904, "one")]
    rows = [(r["doc_id"], r["text"]) for r in docs.select("doc_id", "text").collect()] + [(10**6, "see: A SHORT-item, twice a short item"), (10**6 + 1, None), (10**6 + 2, "One É 1")]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    got = {r["doc_id"]: tuple(r)[1:] for r in contamination(df, spark.createDataFrame(items, "item_id long, text string"), most_bits=most_bits).collect()}
    assert got == contaminated(rows, items)


def test_decontamination_odd_rows(spark, odd):
    from planreuse.llm.decontaminate import contamination

    empty = spark.createDataFrame([], "item_id long, text string")
    assert contamination(odd, empty).where("contaminated").count() == 0
    assert contamination(odd.limit(0), empty).count() == 0


@pytest.mark.parametrize("most_bits", [27, 6])
def test_decontamination_rows_pass_one_by_one(spark, odd, most_bits):
    from planreuse.llm.decontaminate import contamination

    items = [(i, f"q{i} r{i} s{i}") for i in range(30)] + [(90, "a b c"), (91, "e f g"), (92, "lead and trail"), (93, " ".join(LONG.split()[100:120]))]
    rows = [*ODD, (None, "q1 r1 s1 then"), (None, None), (8, "q2 r2 s2 and e f g"), (8, "q2 r2 s2 and e f g")]
    df = spark.createDataFrame(rows, "doc_id long, text string").repartition(3)
    got = [tuple(r) for r in contamination(df, spark.createDataFrame(items, "item_id long, text string"), most_bits=most_bits).collect()]
    want = [(i, *contaminated([(i, t)], items)[i]) for i, t in rows]
    assert sorted(got, key=str) == sorted(want, key=str)


# --- models ----------------------------------------------------------------------------------


def test_toxicity(spark, odd):
    from planreuse.llm.toxicity import learn, score_documents

    d = "/root/testdata/sf0.01"
    docs, labels = spark.read.parquet(f"{d}/documents.parquet"), spark.read.parquet(f"{d}/labels.parquet")
    model = learn(docs, labels)
    r = score_documents(docs, model).join(labels, "doc_id").where("held_out").toPandas()
    assert (r.predicted == r.toxic).mean() > 0.95 and r.score.between(0, 1).all()
    assert score_documents(odd, model).where("score is null").count() == 0
    assert score_documents(odd.limit(0), model).count() == 0
    none = learn(docs, labels.limit(0))
    assert {x["score"] for x in score_documents(odd, none).collect()} == {0.5}


def test_pairs_count_more_than_their_parts():
    from planreuse.llm.toxicity import fit

    rng = np.random.default_rng(0)
    x = (rng.random((1500, 2)) < 0.5).astype(np.uint8)
    y = (x[:, 0] & x[:, 1]).astype(float)
    m = fit(np.c_[x, np.ones(len(x), np.uint8)], y, np.array([0, 1, 2]), 8, epochs=60)
    s = [m.score(np.zeros(len(b), np.int64), np.array(b, np.int64), 1)[0] for b in ([2], [0, 2], [1, 2], [0, 1, 2])]
    assert s[3] > 0.9 and max(s[:3]) < 0.2


def test_toxicity_learns_pairs(spark):
    """Labels depend on a pair of words only: each of the two is as frequent in either class, and held-out labels are not learnt from."""
    from pyspark.sql import functions as F

    from planreuse.llm.toxicity import held_out, learn, score_documents

    rng = random.Random(5)
    rows = []
    for i in range(3000):
        kind = i % 4
        w = [f"w{rng.randint(0, 60)}" for _ in range(25)]
        for word, on in (("zork", kind in (0, 1)), ("blee", kind in (0, 2))):
            if on:
                w[rng.randint(10, 13)] = word
        if kind == 0:
            w[11], w[13] = "zork", "blee"
        if kind == 3 and rng.random() < 0.5:  # far apart: as frequent, but no pair
            w[0], w[24] = "zork", "blee"
        rows.append((i, " ".join(w), int(kind == 0)))
    df = spark.createDataFrame(rows, "doc_id long, text string, toxic int")
    docs, labels = df.select("doc_id", "text"), df.select("doc_id", "toxic")
    model = learn(docs.unionByName(docs), labels, terms=0)
    r = score_documents(docs, model).join(labels, "doc_id").where("held_out").toPandas()
    near = r[r.doc_id % 4 != 3]
    assert (near.predicted == near.toxic).mean() > 0.9
    wrong = labels.withColumn("toxic", F.when(held_out("doc_id"), 1 - F.col("toxic")).otherwise(F.col("toxic")))
    other = learn(docs, wrong, terms=0)
    assert (other.used == model.used).all() and np.allclose(other.linear, model.linear) and np.allclose(other.factors, model.factors)


def test_cotraining(spark, odd):
    from planreuse.llm.cotraining import learn, score_documents

    d = "/root/testdata/sf0.01"
    docs, labels = spark.read.parquet(f"{d}/documents.parquet"), spark.read.parquet(f"{d}/labels.parquet")
    model = learn(docs, labels, rounds=2)
    r = score_documents(docs, model).join(labels, "doc_id").where("held_out").toPandas()
    assert (r.predicted == r.quality).mean() > 0.9
    few = odd.selectExpr("doc_id", "text", "cast(null as string) source", "id as lang", "cast(null as long) n_chars")
    assert score_documents(few, model).where("score is null").count() == 0
    assert score_documents(few.limit(0), model).count() == 0


def test_cotraining_helps_with_few_labels(spark):
    """The exchange of labels raises what each view and both together get right on held-out documents."""
    from planreuse.llm.cotraining import learn, score_documents

    d = "/root/testdata/sf0.1"
    docs, labels = spark.read.parquet(f"{d}/documents.parquet"), spark.read.parquet(f"{d}/labels.parquet")
    auc = {}
    for rounds in (0, 4):
        r = score_documents(docs, learn(docs, labels, sample_rows=60, rounds=rounds)).join(labels, "doc_id").where("held_out").toPandas()
        good, bad = r[r.quality == 1], r[r.quality == 0]
        auc[rounds] = {c: np.mean([np.mean(good[c].to_numpy() > x) for x in bad[c]]) for c in ("text_score", "meta_score", "score")}
    assert auc[4]["text_score"] > auc[0]["text_score"] + 0.03
    assert auc[4]["meta_score"] > auc[0]["meta_score"] and auc[4]["score"] > auc[0]["score"]
    assert min(auc[4].values()) > 0.95


def test_cotraining_reaches_every_unlabelled_row(spark):
    from pyspark.sql import functions as F

    from planreuse.llm.cotraining import learn, text_features

    rng = random.Random(2)
    ids = [r["id"] for r in spark.range(7400).orderBy(F.xxhash64("id")).collect()]
    text = lambda: " ".join(f"w{rng.randint(0, 30)}" for _ in range(12))
    labelled = {i: n % 2 for n, i in enumerate(ids[:600])}
    rows = [(i, text(), "ab"[1 - y], "x", 60) for i, y in labelled.items()]
    rows += [(i, text(), "c", "x", 60) for i in ids[600:7100]]  # the metadata say nothing
    rows += [(i, "zonk " + text(), "b", "x", 60) for i in ids[7100:]]  # the last by id hash
    docs = spark.createDataFrame(rows, "doc_id long, text string, source string, lang string, n_chars long").repartition(5)
    labels = spark.createDataFrame(list(labelled.items()), "doc_id long, quality int")
    model = learn(docs, labels, rounds=1)
    import pyarrow as pa

    # alike but for the word, so only what the pool taught about it differs
    with_it, without = model.text.raw(text_features(pa.array(["zonk w1 w2 w3 w4 w5", "zink w1 w2 w3 w4 w5"]))[1])
    assert without - with_it > 0.5  # source b is of class 0


def test_packed_features():
    from planreuse.llm.cotraining import META, SHAPES, TERMS, border, pack, unpack

    rng = np.random.default_rng(0)
    t = np.where(rng.random((50, TERMS)) < 0.1, rng.random((50, TERMS)), 0).astype(np.float32)
    t[3] = 0
    m = np.concatenate([rng.random((50, SHAPES)), rng.random((50, META)) < 0.02], axis=1).astype(np.float32)
    import pyarrow as pa

    a, b = unpack(pa.array(pack([t, m]), pa.binary()))
    assert np.allclose(a, t, rtol=1e-3, atol=1e-6) and (b == m).all()
    assert border({5: 2, 9: 3}, 4) == (5, 0.5) and border({5: 2, 9: 3}, 6)[0] == 4 and border({}, 3)[1] == 0
