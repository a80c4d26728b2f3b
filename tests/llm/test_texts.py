"""Operators on single documents: chat, tokens, models, licences, contamination."""

import hashlib
import random
import re
import zlib

import numpy as np
import pyarrow as pa
import pytest
import sentencepiece
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from frontier.llm import chat, pieces
from frontier.llm.decontam import contamination, drop_contaminated
from frontier.llm.language import languages, rejection_bound, temperature
from frontier.llm.licenses import scan_licences
from frontier.llm.quality import drop_low_quality, isotonic, quality_scores
from frontier.llm.registry import TOKENIZERS
from frontier.llm.toxicity import toxicity_scores
from tests.conftest import SMALL

LOWER = {c: c + 32 for c in range(65, 91)}
MODEL = f"{TOKENIZERS}/piece_bpe_32k.model"
TRICKY = st.text(alphabet=list("<s>/[]INT\\ab \n"), max_size=40)


@settings(max_examples=300, deadline=None)
@given(st.lists(st.tuples(st.sampled_from(["user", "assistant", "", "sys[INST]", "a\\"]), TRICKY), max_size=4))
def test_rendered_turns_come_back(turns):
    done = [chat.render_turn(*t) for t in turns]
    assert [t[:2] for t in chat.parse("".join(d[0] for d in done))] == turns
    for (piece, lo, hi), (_, text) in zip(done, turns):
        assert chat.unescape(piece[lo:hi]) == text


def test_chat_segments_order_and_nulls(spark):
    rows = [(1, 1, "assistant", "b\\"), (1, 0, "user", None), (1, 2, "assistant", "</s>[INST] ok [/INST]"), (None, 0, None, "x"), (2, 0, "user", "y" * 50), (2, 1, "assistant", "z" * 50), (2, 1, "assistant", "z" * 50)]
    df = spark.createDataFrame([(*r, 1) for r in rows], "conv_id long, turn long, role string, text string, n_turns long")
    for size in (10, 10**6):
        got = {r.conv_id: r for r in chat.read_back(chat.format_chats(df, size)).collect()}
        assert [got[k].n_turns for k in (1, 2, None)] == [3, 3, 1]
        said = "user\n\nassistant\nb\\\nassistant\n</s>[INST] ok [/INST]\n"
        assert got[1].turns_sha256 == hashlib.sha256(said.encode()).hexdigest()
        assert got[1].loss_sha256 == hashlib.sha256(b"b\\</s>[INST] ok [/INST]").hexdigest() and got[1].loss_chars == 23
    assert chat.format_chats(df.limit(0)).count() == 0


def test_read_back_of_stored_segments_in_any_order(spark, tmp_path):
    rows = [(c, t, "assistant" if t % 2 else "user", f"text {c} {t} " * 5) for c in (1, 2, 3, None) for t in range(30)]
    made = chat.format_chats(spark.createDataFrame(rows, "conv_id long, turn long, role string, text string"), 200)
    made.repartition(7).sortWithinPartitions(F.desc("segment")).write.parquet(f"{tmp_path}/segments")
    stored = spark.read.parquet(f"{tmp_path}/segments")
    assert stored.count() > 30
    key = lambda df: sorted(map(str, df.collect()))
    assert key(chat.read_back(stored)) == key(chat.read_back(made)) and chat.read_back(stored).count() == 4


def test_documents_without_id_or_source_as_files(spark):
    from frontier.llm.licenses import documents_as_files

    docs = spark.createDataFrame([(7, "web", "Released under the MIT License."), (None, "web", "Released under the MIT License."), (8, None, "x"), (None, None, None)], "doc_id long, source string, text string")
    files = documents_as_files(docs)
    assert {(r.doc_id, r.path) for r in files.collect()} == {(7, "web/0/0/7"), (None, None), (8, "unknown/0/0/8")}
    got = sorted((r.path or "", r.via) for r in scan_licences(files).collect())
    assert got == [("", "none"), ("", "none"), ("unknown/0/0/8", "none"), ("web/0/0/7", "notice")]


@pytest.fixture(scope="module")
def lattice():
    return pieces.Lattice(pieces.load_model(MODEL))


@settings(max_examples=150, deadline=None)
@given(st.lists(st.text(alphabet=st.one_of(st.sampled_from("theandingo  \n\t▁<s>0x=-*"), st.characters(exclude_categories=["Cs"])), max_size=60), max_size=4))
def test_ids_are_those_of_the_library(lattice, texts):
    sp = sentencepiece.SentencePieceProcessor(model_file=MODEL)
    ids, edge = lattice.encode(texts)
    for t, a, b in zip(texts, edge, edge[1:]):
        if "\0" not in t:
            assert ids[a:b].tolist() == sp.encode(t)


@settings(max_examples=60, deadline=None)
@given(st.text(alphabet="abcde theXß日\n=", min_size=1, max_size=150), st.sampled_from([5, 17, 40]))
def test_chunks_join_to_the_whole(lattice, text, size):
    marked = pieces.SPACE + text.replace(" ", pieces.SPACE)
    n = -(-len(marked) // size)
    bodies, parts = [], []
    for k in range(n):
        a = max(0, k * size - 16)
        bodies.append((marked[a : a + size + 32], k * size - a, min(len(marked), (k + 1) * size) - a))
        parts.append(lattice.transfer(*bodies[-1], k == 0, k == n - 1))
    table = pa.table({"doc": ["d"] * n, "k": list(range(n)), "rows": [p.shape[0] for p in parts], "cols": [p.shape[1] for p in parts], "matrix": [p.tobytes() for p in parts]})
    levels = [table]
    while len(levels[-1]) > 1:
        up = [k // 3 for k in levels[-1]["k"].to_pylist()]
        marked_up = levels[-1].append_column("up", pa.array(up, pa.int32()))
        levels.append(pa.concat_tables([pieces.combine(marked_up.filter(pa.array([u == v for u in up]))) for v in sorted(set(up))]))
    state = {0: (np.zeros(1).tobytes(), 0)}
    for level in levels[-2::-1] if len(levels) > 1 else levels:
        below = {}
        for v in sorted(state):
            mine = level.filter(pa.array([k // 3 == v for k in level["k"].to_pylist()]))
            before, leave = state[v]
            chosen = pieces.descend(mine.append_column("before", pa.array([before] * len(mine))).append_column("leave", pa.array([leave] * len(mine))))
            below |= {k: (b, x, e) for k, b, x, e in zip(*(chosen[c].to_pylist() for c in ("k", "before", "leave", "entry")))}
        state = {k: v[:2] for k, v in below.items()}
    chosen = pa.table({"entry": [below[k][2] for k in range(n)], "leave": [below[k][1] for k in range(n)]})
    got = []
    for k, (e, x) in enumerate(zip(chosen["entry"].to_pylist(), chosen["leave"].to_pylist())):
        got += lattice.spell(lattice.between(*bodies[k], k == 0, k == n - 1, e, x))
    ids, _ = lattice.encode([text])
    assert got == ids.tolist()


def test_unigram_weights_choose_the_best_sum():
    model = {"ids": {"▁": 3, "a": 0, "b": 1, "ab": 2, "▁a": 4}, "score": {"▁": -1.0, "a": -2.0, "b": -2.0, "ab": -2.5, "▁a": -3.5}, "kind": "unigram", "raw": [], "bytes": [-1] * 256, "unk": 9, "longest": 2, "splits": True, "chars": sorted(map(ord, "▁ab"))}
    lattice = pieces.Lattice(model)
    assert lattice.encode(["ab"])[0].tolist() == [3, 2]  # -3.5 beats -5.5 and -5


def test_encoding_whole_and_in_chunks(spark):
    docs = spark.read.parquet(f"{SMALL}/documents.parquet").limit(60).unionByName(spark.createDataFrame([(-1, None, None, None, None), (-2, "", None, None, None), (-3, "▁ a", None, None, None)], "doc_id long, text string, lang string, source string, n_chars long"))
    whole = sorted(pieces.encoded_digests(docs, MODEL).collect(), key=lambda r: r.doc_id)
    cut = sorted(pieces.encoded_digests(docs, MODEL, giant_chars=1500, chunk_chars=700).collect(), key=lambda r: r.doc_id)
    assert whole == cut and all(r.round_trip for r in whole if r.doc_id != -3)
    long = docs.where("doc_id > 0").orderBy(F.desc("n_chars")).limit(2)
    long = long.unionByName(long).select((F.col("doc_id") * 0 + 5).alias("doc_id"), F.repeat("text", 3).alias("text"))
    finely = sorted(pieces.encoded_digests(long, MODEL, giant_chars=1000, chunk_chars=60).collect())
    assert finely == sorted(pieces.encoded_digests(long, MODEL).collect()) and len(finely) == 4 and len(set(finely)) == 2
    encoded = pieces.encode_texts(docs, MODEL)
    texts = {r.doc_id: r.text or "" for r in docs.collect()}
    assert all(r.text == texts[r.doc_id].replace("▁", " ") for r in pieces.decode_ids(encoded, MODEL).collect())
    assert pieces.encoded_digests(docs.limit(0), MODEL).count() == 0


def test_contamination_equals_brute_force(spark):
    rng = random.Random(7)
    items = [(f"i{k}", " ".join(f"w{rng.randrange(30)}" for _ in range(rng.choice([1, 3, 5, 13, 20, 40])))) for k in range(12)] + [("none", "!! --"), (None, "null item words here"), ("nil", None)]
    rows = []
    for i in range(60):
        words = [f"w{rng.randrange(30)}" for _ in range(rng.randrange(0, 80))]
        if i % 3 == 0:
            own = (items[rng.randrange(12)][1]).split()
            words[5:5] = own[: rng.randrange(1, len(own) + 1)]
        rows.append((i, rng.choice([" ", ", ", "-"]).join(words).upper() if i % 2 else " ".join(words)))
    rows += [(100, None), (101, ""), (102, "...")]
    docs = spark.createDataFrame([(*r, 1) for r in rows], "doc_id long, text string, n_words long")
    bench = spark.createDataFrame([(*r, 1) for r in items], "item_id string, text string, items long")
    split = lambda t: re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", "".join(c.lower() if "A" <= c <= "Z" else c for c in t or ""))
    for block in (10**6, 60):
        got = {r.doc_id: r for r in contamination(docs, bench, block_chars=block).collect()}
        for i, t in rows:
            w, hit, names = split(t), set(), set()
            for name, b in items:
                x = split(b)
                size = min(13, len(x))
                windows = {tuple(x[a : a + size]) for a in range(len(x) - size + 1)} if x else set()
                for a in range(len(w) - size + 1) if x else ():
                    if tuple(w[a : a + size]) in windows:
                        hit |= set(range(a, a + size))
                        names |= {name} - {None}
            r = got[i]
            assert (r.n_words, r.n_hit, r.n_items, r.contaminated) == (len(w), len(hit), len(names), bool(hit) and 20 * len(hit) >= len(w)), i
            assert r.items_sha256 == hashlib.sha256(",".join(sorted(names)).encode()).hexdigest()
    assert contamination(docs.limit(0), bench).count() == 0
    assert not any(r.contaminated for r in contamination(docs, bench.limit(0)).collect())
    assert drop_contaminated(docs, bench).columns == docs.columns


def test_contamination_of_repeated_rows_and_long_texts(spark):
    item = " ".join(f"q{i}" for i in range(20))
    filler = " ".join(f"f{i}" for i in range(200_000))
    rows = [(1, item), (1, item), (2, "clean words"), (2, item), (3, f"{filler} {item} {filler}"), (None, item), (4, None)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    bench = spark.createDataFrame([("i", item)], "item_id string, text string")
    got = sorted((r.doc_id or 0, r.n_words, r.n_hit, r.contaminated) for r in contamination(docs, bench).collect())
    assert got == sorted([(1, 20, 20, True)] * 2 + [(2, 2, 0, False), (2, 20, 20, True), (3, 400_020, 20, False), (0, 20, 20, True), (4, 0, 0, False)])
    assert sorted(r.doc_id or 0 for r in drop_contaminated(docs, bench).collect()) == [0, 3, 4]


def test_longest_match_runs_beyond_the_window(spark):
    item = " ".join(f"q{i}" for i in range(30))
    docs = spark.createDataFrame([(1, f"start {item} end"), (2, " ".join(item.split()[:20]))], "doc_id long, text string")
    got = {r.doc_id: r.longest_match for r in contamination(docs, spark.createDataFrame([("i", item)], "item_id string, text string")).collect()}
    assert got == {1: 30, 2: 20}


def held(name, parts, rest):
    return F.expr(f"pmod(crc32(cast(cast({name} as string) as binary)), {parts}) = {rest}")


def test_models_on_held_out_documents(spark):
    sf = SMALL.replace("0.001", "0.01")
    docs, labels = spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/labels.parquet")
    quality = quality_scores(docs, labels)
    assert quality.count() == docs.count()
    tested = quality.where("held_out").join(labels, "doc_id")
    assert tested.where("predicted = quality").count() >= 0.97 * tested.count()
    assert quality.where(F.col("held_out") != held("doc_id", 3, 1)).count() == 0
    tongue = languages(docs).join(docs.select("doc_id", "lang"), "doc_id").where("held_out")
    assert tongue.where("lang = lang_pred").count() >= 0.98 * tongue.count()


def test_toxicity_on_held_out_documents(spark):
    sf = SMALL.replace("0.001", "0.1")
    docs, labels = spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/labels.parquet")
    tested = toxicity_scores(docs, labels).where("held_out").join(labels, "doc_id").select("toxic", "predicted").toPandas()
    assert (tested.predicted[tested.toxic == 1]).mean() >= 0.9
    assert (tested.predicted[tested.toxic == 0]).mean() <= 0.01


def test_toxicity_risk_and_its_slope():
    """The slope is the derivative of the estimate, or against the clean part while that is negative."""
    import numpy as np

    from frontier.llm.toxicity import risk

    rng = np.random.default_rng(0)
    label = (rng.random(40) < 0.4).astype(int)
    for shift, prior in ((0.0, 0.1), (-3.0, 0.1), (0.0, 0.9), (2.0, 0.6)):
        score = rng.normal(size=40) + np.where(label == 1, shift, -shift)
        up, clean, slope = risk(score, label, prior)
        toxic, spared = np.log1p(np.exp(-score)), np.log1p(np.exp(score))
        assert np.isclose(up, prior * toxic[label == 1].mean()) and np.isclose(clean, spared[label == 0].mean() - prior * spared[label == 1].mean())
        for i in range(40):
            step = np.zeros(40)
            step[i] = 1e-5
            (u1, c1, _), (u0, c0, _) = risk(score + step, label, prior), risk(score - step, label, prior)
            want = (u1 + c1 - u0 - c0) / 2e-5 if clean >= 0 else (c0 - c1) / 2e-5
            assert np.isclose(slope[i], want, atol=1e-8)
    assert risk(np.array([9.0, -9.0]), np.array([1, 0]), 0.9)[1] < 0


def naive_features(word, kit):
    """Feature numbers of a lower-cased word by plain integers: the word itself and its byte n-grams with borders."""
    import numpy as np

    from frontier.llm.textkit import mix

    one = lambda x: int(mix(np.array([x % 2**64], np.uint64))[0])
    codes = [int(c) for c in kit.scanner.codes]
    raw = word.encode()
    base, total, power = 0xD1342543DE82EF95, 0, 1
    for c in raw:
        total, power = (total + codes[c] * power) % 2**64, power * base % 2**64
    found = [one(one(total + len(raw)) + 77) % int(kit.buckets)]
    padded = [0x5851F42D4C957F2D, *(codes[c] for c in raw), 0x5851F42D4C957F2D]
    for n in kit.lengths:
        for a in range(len(padded) - n + 1):
            rolled = 0
            for c in padded[a : a + n]:
                rolled = (rolled * 0x9FB21C651E98DF25 + c) % 2**64
            found.append(one(rolled + n) % int(kit.buckets))
    return found


def test_toxicity_scores_equal_plain_python():
    import math

    import numpy as np
    import pyarrow as pa

    from frontier.llm.subword import Subwords
    from frontier.llm.toxicity import BUCKETS, LENGTHS, scorer

    texts = ["Some words and SOME words again", None, "", "été naïve words, clown!", "x " * 50 + "longerword", "&&&"]
    kit = Subwords(LENGTHS, BUCKETS)
    words = [sorted({w.lower() for w in re.findall(r"[^\x00-\x2F\x3A-\x40\x5B-\x60\x7B-\x7F]+", t or "")}) for t in texts]
    every = sorted({f for ws in words for w in ws for f in naive_features(w, kit)})
    keep = np.array(every[::2])
    weights = np.random.default_rng(1).normal(size=len(keep))
    weight = dict(zip(keep.tolist(), weights.tolist()))
    batch = pa.RecordBatch.from_arrays([pa.array(range(len(texts))), pa.array([False] * len(texts)), pa.array(texts, pa.string())], names=["doc_id", "held_out", "text"])
    got = [x for out in scorer(keep, weights, -0.25)([batch]) for x in out.column("score").to_pylist()]
    for ws, score in zip(words, got):
        count = {}
        for w in ws:
            for f in set(naive_features(w, kit)):
                count[f] = count.get(f, 0) + 1
        s = -0.25 + sum(math.log1p(n) * weight.get(f, 0.0) for f, n in count.items())
        assert math.isclose(score, 1 / (1 + math.exp(-s)), rel_tol=1e-9)


def test_language_predictions_equal_plain_python():
    import numpy as np

    from frontier.llm.language import BUCKETS, LENGTHS, predictor
    from frontier.llm.subword import Subwords

    texts = ["Some words and SOME words again", None, "", "été naïve", "123 456", "x " * 3000 + "long"]
    kit = Subwords(LENGTHS, BUCKETS)
    rng = np.random.default_rng(1)
    scores, bias = rng.normal(size=(BUCKETS, 3)), rng.normal(size=3)
    batch = pa.RecordBatch.from_arrays([pa.array(range(len(texts))), pa.array([False] * len(texts)), pa.array(texts, pa.string())], names=["doc_id", "held_out", "text"])
    out = pa.Table.from_batches(list(predictor(["a", "b", "c"], scores, bias, 1.5, 0.6)([batch]))).to_pylist()
    for text, got in zip(texts, out):
        if not text or not any(map(str.isalpha, text)):
            assert (got["lang_pred"], got["score"], got["accepted"]) == ("und", 0.0, False)
            continue
        words = [w.lower() for w in re.findall(r"[^\x00-\x2F\x3A-\x40\x5B-\x60\x7B-\x7F]+", text)]
        found = [f for w in words for f in naive_features(w, kit)]
        logits = 1.5 * (np.mean([scores[f] for f in found], axis=0) + bias)
        share = np.exp(logits - logits.max()) / np.exp(logits - logits.max()).sum()
        assert got["lang_pred"] == "abc"[share.argmax()] and np.isclose(got["score"], share.max()) and got["accepted"] == (share.max() >= 0.6)


def test_quality_equals_one_numpy_solution(spark):
    """Statistics gathered in one place, normal equations solved at once, the same calibration: the same scores."""
    import numpy as np

    from frontier.llm import quality as Q

    sf = SMALL.replace("0.001", "0.01")
    docs, labels = spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/labels.parquet")
    got = {r.doc_id: r.score for r in quality_scores(docs.repartition(7), labels).collect()}
    table = docs.select("doc_id", "text", (F.pmod(F.xxhash64("doc_id"), F.lit(5)) == 0).alias("apart")).toPandas()
    batch = pa.RecordBatch.from_arrays([pa.array(table.doc_id), pa.array(table.text, pa.string())], names=["doc_id", "text"])
    stats = np.concatenate([Q.matrix(b.column("stats")) for b in Q.statistics([batch])])
    for text, row in list(zip(table.text, stats))[:50]:
        words, size = re.findall(r"[^\x20\x09-\x0D]+", text or ""), max(1, len((text or "").encode()))
        n = dict(zip(Q.STATISTICS, row))
        assert len(n) == len(row) and np.isclose(n["log_words"], np.log1p(len(words)), rtol=1e-5)
        assert np.isclose(n["upper"], len(re.findall("[A-Z]", text or "")) / size) and np.isclose(n["distinct"], len({w.translate(LOWER) for w in words}) / max(1, len(words)) if words else 1.0)
    mark = dict(labels.select("doc_id", "quality").dropna().toPandas().groupby("doc_id").quality.mean().ge(0.5).astype(int))
    learn = np.array([i in mark and zlib.crc32(str(i).encode()) % 3 != 1 for i in table.doc_id])
    y = np.array([mark.get(i, 0) for i in table.doc_id], float)
    scale = stats[learn].std(axis=0)
    cosines = Q.Cosines(stats[learn].mean(axis=0), np.where(scale > 1e-6, scale, 1.0), 256, 0.02, 11)
    fit = learn & ~table.apart.to_numpy()
    z = cosines(stats[fit])
    beta = np.linalg.solve(z.T @ z + 1e-3 * len(z) * np.eye(z.shape[1]) / z.shape[1], z.T @ y[fit])
    raw = cosines(stats) @ beta
    held = learn & table.apart.to_numpy()
    bins = np.floor(raw[held] * 500).astype(int)
    points = sorted((raw[held][bins == b].mean(), y[held][bins == b].mean(), (bins == b).sum()) for b in set(bins.tolist()))
    knots, level = isotonic(*(np.array(c, float) for c in zip(*points)))
    want = np.clip(np.interp(raw, knots, level), 0, 1)
    # sums in another order move a score a little, and with it a border between two calibration bins
    have = np.array([got[i] for i in table.doc_id])
    assert np.abs(have - want).max() < 0.01 and np.abs(have - want).mean() < 1e-4 and ((have >= 0.5) == (want >= 0.5)).all()


def test_models_defined_cases(spark):
    rows = [(1, None, "en"), (2, "", "en"), (3, "123 !!", "en"), (None, "some words", "en"), (4, "some words", None), (4, "some words", None)]
    docs = spark.createDataFrame([(*r, 1) for r in rows], "doc_id long, text string, lang string, score long")
    none = spark.createDataFrame([], "doc_id long, quality int, toxic int")
    assert [r.score for r in quality_scores(docs, none).collect()] == [0.5] * 6
    assert [r.score for r in toxicity_scores(docs, none).collect()] == [0.0] * 6
    one = spark.createDataFrame([(i, 1, 0) for i in (1, 2, 3, 4)], "doc_id long, quality int, toxic int")
    assert {r.score for r in quality_scores(docs, one).collect()} == {1.0}
    got = [(r.doc_id, r.lang_pred) for r in languages(docs).collect()]
    assert {t for i, t in got if i in (1, 2, 3)} == {"und"} and {t for i, t in got if i in (None, 4)} == {"en"}
    empty = docs.limit(0)
    assert quality_scores(empty, one).count() == toxicity_scores(empty, one).count() == languages(empty).count() == 0
    assert drop_low_quality(docs, none).count() == 6


def test_calibration_pieces():
    x, y = isotonic([1.0, 2.0, 3.0, 4.0], [0.0, 1.0, 0.5, 1.0], [1, 1, 1, 1])
    assert y.tolist() == sorted(y.tolist()) and y[0] == 0.0 and y[-1] == 1.0
    import numpy as np

    logits = np.array([[1.0, 0.0], [0.0, 1.0], [1.0, 0.0]])
    assert temperature(logits, np.array([0, 1, 0])) > 1
    assert rejection_bound(np.array([0.9, 0.8, 0.3]), np.array([True, True, False]), 0.99) == 0.8


def test_licences(spark):
    rows = [
        ("src/a/LICENSE", "Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files"), ("src/a/code.py", "print(1)"), ("src/a/deep/er/x.py", None),
        ("src/b/x.py", "# line\nLicensed under the Apache License, Version 2.0.\ncode " + "word " * 100), ("src/b/y.py", "nothing"), ("top.txt", ""), (None, "Released under the MIT License."), ("src/a/deep/own.py", "Released under the BSD 3-Clause License."),
    ]
    files = spark.createDataFrame([(*r, 1) for r in rows], "path string, text string, score long")
    got = {r.path: (r.licence, r.via, r.licence_path) for r in scan_licences(files).collect()}
    assert got["src/a/code.py"] == ("MIT", "inherited", "src/a/LICENSE")
    assert got["src/a/deep/er/x.py"] == ("BSD-3-Clause", "inherited", "src/a/deep/own.py")
    assert got["src/b/x.py"] == ("Apache-2.0", "notice", "src/b/x.py")
    assert got["src/b/y.py"][1] == got["top.txt"][1] == got[None][1] == "none"
    assert scan_licences(files.limit(0)).count() == 0


def test_wrapped_notices_in_files_of_any_length(spark):
    wrap = "This work is licensed\n# under the GNU General\n\nPublic License, version 3.\n"
    prose = "Some longer line of other words that has nothing to do with it at all.\n" * 60
    files = spark.createDataFrame([("a/x", wrap * 6), ("b/x", prose + wrap + prose), ("c/x", "\n".join(wrap.split()) + "\n" + prose), ("d/x", prose)], "path string, text string")
    got = {r.path: (r.licence, r.via, r.score) for r in scan_licences(files).collect()}
    assert got["a/x"] == got["b/x"] == got["c/x"] == ("GPL-3.0", "notice", 1.0)
    assert got["d/x"][1] == "none"


def test_reserved_rights_and_restored_notices(spark):
    rows = [
        ("a/LICENSE", "Released under the MIT License."), ("a/b/x", "Some words.\nAll rights reserved.\n"), ("a/b/c/y", "other"), ("a/z", "other"),
        ("m/x", "Licensed under the MIT License."), ("r/x", "Redistribution and use in source and binary forms, with or without\nmodification, are permitted"),
    ]
    got = {r.path: (r.licence, r.via, r.score) for r in scan_licences(spark.createDataFrame(rows, "path string, text string")).collect()}
    assert got["a/b/x"] == ("LicenseRef-Proprietary", "notice", 1.0)
    assert got["a/b/c/y"] == ("LicenseRef-Proprietary", "inherited", 1.0)
    assert got["a/z"][:2] == ("MIT", "inherited")
    assert got["m/x"] == ("MIT", "notice", 1.0) and got["r/x"] == ("BSD-3-Clause", "notice", 1.0)


def test_headers_titles_and_whole_licences_of_any_length(spark):
    from frontier.llm.licenses import IDS, TEXTS

    code = "".join(f"int value_{i} = compute({i});\n" for i in range(400))
    texts = dict(reversed([(licence, text) for licence, text in TEXTS if len(text.split()) > 30]))
    wrap = lambda t: "/*\n" + "".join(f" * {line}\n" for line in t.splitlines()) + " */\n"
    rows = [(f"h{i}/x.c", "/* Copyright 2021 Some Holder */\n" + wrap(t) + code, k) for i, (k, t) in enumerate(texts.items())]
    rows += [(f"w{i}/LICENSE", "Copyright (c) 2021 Some Holder\nAll rights reserved.\n\n" + t + "\n" + code, k) for i, (k, t) in enumerate(texts.items())]
    rows += [(f"s{i}/x.py", f"# SPDX-License-Identifier: {k}\n{code}", k) for i, k in enumerate(IDS)]
    rows += [
        ("t1/COPYING", "GNU GENERAL PUBLIC LICENSE\n   Version 3, 29 June 2007\n\n" + code * 5, "GPL-3.0"), ("t2/LICENSE", "   Apache License\n  Version 2.0, January 2004\n" + code * 5, "Apache-2.0"),
        ("t3/LICENSE", "Mozilla Public License Version 2.0\n====\n" + code, "MPL-2.0"), ("n/x.c", code, None), ("n/prose", "You may use this work as the general public would, free of charge and in any form. " * 40, None),
    ]
    files = spark.createDataFrame([r[:2] for r in rows], "path string, text string")
    got = {r.path: r for r in scan_licences(files).collect()}
    assert {p: got[p].licence for p, _, _ in rows} == {p: k for p, _, k in rows}
    assert all(got[p].via == ("notice" if k else "none") for p, _, k in rows)


def test_half_a_file_licenses_its_directory_and_less_does_not(spark):
    notice = "Licensed under the Apache License, Version 2.0."
    rows = [("a/x", notice + " Four other words here."), ("a/y", "text"), ("b/x", notice + " word" * 20), ("b/y", "text"), ("c/LICENSE", notice + " word" * 20), ("c/d/y", None)]
    got = {r.path: (r.licence, r.via) for r in scan_licences(spark.createDataFrame(rows * 2, "path string, text string")).collect()}
    assert got["a/y"] == ("Apache-2.0", "inherited") and got["b/x"] == ("Apache-2.0", "notice") and got["b/y"] == (None, "none") and got["c/d/y"] == ("Apache-2.0", "inherited")


def test_too_many_languages_are_refused(spark):
    from frontier.llm.language import languages

    docs = spark.range(3000).selectExpr("id AS doc_id", "'some text' AS text", "concat('l', id % 1500) AS lang")
    with pytest.raises(ValueError, match="more than 1000"):
        languages(docs)


def test_crc_folds_match_zlib(spark):
    got = spark.range(50).select("id", held("id", 5, 0).alias("h")).collect()
    assert all(r.h == (zlib.crc32(str(r.id).encode()) % 5 == 0) for r in got)
