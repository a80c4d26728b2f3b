"""Operators on groups of documents against brute force: Jaccard join, exact dedup, sentence spans."""

import hashlib
import random
import re

import numpy as np
import pyarrow as pa
import pytest

from frontier.llm import jaccard as J
from frontier.llm.exact import DigestIndex, drop_copies, exact_groups
from frontier.llm.kit import connected_components, likely_among, shared_dir
from frontier.llm.spans import drop_repeated_spans

DOCS = "doc_id long, text string, n long, label string"


def frame(spark, rows):
    """Documents with extra columns whose names clash with ours."""
    return spark.createDataFrame([(i, t, 5, "x") for i, t in rows], DOCS)


def shingles(text, width):
    words = re.findall(r"[^\x20\x09-\x0D]+", "".join(c.lower() if "A" <= c <= "Z" else c for c in text or ""))
    if not words:
        return set()
    return {tuple(words[i : i + width]) for i in range(len(words) - width + 1)} if len(words) >= width else {tuple(words)}


def brute_components(rows, width, num):
    sets = {i: shingles(t, width) for i, t in rows}
    label = {i: i for i in sets}

    def root(i):
        while label[i] != i:
            i = label[i]
        return i

    for a in sets:
        for b in sets:
            if a < b and sets[a] and sets[b] and 100 * len(sets[a] & sets[b]) >= num * len(sets[a] | sets[b]):
                x, y = sorted((root(a), root(b)))
                label[y] = x
    return {i: (len(sets[i]), root(i)) for i in sets}


def near_copies(seed, groups=6, size=7):
    rng = random.Random(seed)
    rows = [(900, None), (901, ""), (902, " \t\n"), (903, "one two"), (904, "one two"), (905, "One TWO"), (906, "x y z")]
    n = 0
    for _ in range(groups):
        base = [f"w{rng.randrange(60)}" for _ in range(rng.choice([4, 8, 30, 120, 400]))]
        for _ in range(size):
            words = list(base)
            for _ in range(rng.choice([0, 0, 1, 1, 2, 5])):
                words[rng.randrange(len(words))] = f"v{rng.randrange(9)}"
            rows.append((n, " ".join(words)))
            n += 1
    rng.shuffle(rows)
    return rows


@pytest.mark.parametrize(("seed", "width", "num"), [(1, 4, 85), (2, 5, 80), (3, 2, 60)])
def test_jaccard_classes_equal_brute_force(spark, seed, width, num):
    rows = near_copies(seed)
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in J.jaccard_classes(frame(spark, rows), width, num, 100, cell_rows=3, hub_rows=2, block_rows=3).collect()}
    assert got == brute_components(rows, width, num)


@pytest.mark.parametrize(("seed", "block_rows"), [(1, 3), (4, 1000)])
def test_every_link_of_a_document_is_counted(spark, seed, block_rows):
    rows = [*near_copies(seed), (950, "one two"), (950, "one two")]
    found = J.jaccard_classes(frame(spark, rows), 4, 85, 100, cell_rows=3, hub_rows=2, block_rows=block_rows).collect()
    sets = {i: shingles(t, 4) for i, t in rows}
    want = {a: sum(1 for b in sets if a != b and sets[a] and 100 * len(sets[a] & sets[b]) >= 85 * len(sets[a] | sets[b])) for a in sets}
    assert len(found) == len(rows) and {r.doc_id: r.n_links for r in found} == want
    pairs, forest = sum(want.values()) // 2, len(sets) - len({r.component_id for r in found})
    assert pairs > forest > 0


def test_a_block_without_a_partner_counts_no_links_again():
    def counted(y, sides):
        body = np.arange(20, dtype=np.uint64).tobytes()
        rows = pa.RecordBatch.from_pydict({"component": [1] * 3, "x": [0] * 3, "y": [y] * 3, "side": sides, "copies": [1, 2, 3], "doc_id": [7, 8, 9], "body": [body] * 3})
        return {d: n for b in J.link_counter(85, 100)(iter([rows])) for d, n in zip(*(c.to_pylist() for c in b.columns))}

    assert counted(0, [0, 0, 0]) == {7: 5, 8: 4, 9: 3}
    assert counted(1, [0, 0, 1]) == {7: 3, 8: 3, 9: 3} and counted(1, [1, 0, 1]) == {7: 2, 8: 4, 9: 2}
    assert counted(1, [0, 0, 0]) == {} == counted(1, [1, 1, 1])


def variants(count, swaps, seed=7, length=200):
    """Near copies of one text: each has `swaps` words replaced by words of its own."""
    rng = random.Random(seed)
    base = [f"w{k}" for k in range(length)]
    rows = []
    for i in range(count):
        words = list(base)
        for at in rng.sample(range(length), swaps[i % len(swaps)]):
            words[at] = f"x{i}y{at}"
        rows.append((i, " ".join(words)))
    return rows


def test_a_group_that_passes_the_bound_but_does_not_all_link_makes_no_pairs(spark, monkeypatch):
    """2,000 near copies, of which most pairs pass the bound and few link: forests, not pairs."""
    rows = variants(2000, (2, 4, 5, 6))
    made = []
    real = J.materialize

    def counted(df, tag):
        out = real(df, tag)
        made.append((tag, out.count()))
        return out

    monkeypatch.setattr(J, "materialize", counted)
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in J.jaccard_classes(frame(spark, rows), 4, 85, 100, cell_rows=300, block_rows=300).collect()}
    sets = {i: shingles(t, 4) for i, t in rows}
    members = sorted(set().union(*sets.values()))
    place = {m: k for k, m in enumerate(members)}
    grid = np.zeros((len(rows), len(members)), np.float32)
    for i, s in sets.items():
        grid[i, [place[m] for m in s]] = 1
    both = grid @ grid.T
    size = grid.sum(axis=1)
    link = 100 * both >= 85 * (size[:, None] + size[None, :] - both)
    label = np.arange(len(rows))
    while True:
        low = np.array([label[link[i]].min() for i in range(len(rows))])
        if (low == label).all():
            break
        label = low
    assert got == {i: (len(sets[i]), int(label[i])) for i in range(len(rows))}
    loose = (link.sum() - len(rows)) / (len(rows) * (len(rows) - 1))
    assert 0.01 < loose < 0.9 and len(set(label.tolist())) > 1
    assert all(n <= 200 * len(rows) for tag, n in made if tag != "jaccard-cells"), made


@pytest.mark.parametrize("split", [0, 7])
def test_shared_counts_equal_set_intersections(split):
    rng = np.random.default_rng(2)
    sets = [np.unique(rng.integers(0, 400, rng.integers(0, 60)).astype(np.uint64)) for _ in range(90)]
    sets += [np.unique(np.concatenate([np.arange(30), rng.integers(0, 400, 9)]).astype(np.uint64)) for _ in range(90)]
    got = J.shared_counts(sets, split)
    for i in range(split or len(sets)):
        for j in range(max(split, i + 1), len(sets)):
            assert got[i, j - split] == len(np.intersect1d(sets[i], sets[j]))


def test_jaccard_defined_cases(spark):
    text = "a b c d e f g h i j"
    rows = [(3, text), (1, text), (1, text), (None, text), (None, None)]
    got = sorted((r.doc_id if r.doc_id is not None else -1, r.component_id if r.component_id is not None else -1) for r in J.jaccard_classes(frame(spark, rows), 4, 85).collect())
    assert got == [(-1, -1), (-1, -1), (1, 1), (1, 1), (3, 1)]
    assert J.jaccard_classes(frame(spark, []), 4, 85).count() == 0
    kept = J.drop_near_copies(frame(spark, rows))
    assert kept.columns == ["doc_id", "text", "n", "label"] and 3 not in [r.doc_id for r in kept.collect()]


def test_tree_finds_all_that_the_bound_admits():
    rng = np.random.default_rng(1)
    points = rng.poisson(2, (500, J.GROUPS)).astype("<i4")
    points[100:160] = points[100] + (rng.random((60, J.GROUPS)) < 0.05)
    sizes = points.sum(axis=1)
    tree = J.CountTree(points, sizes)
    for i in range(0, 500, 7):
        bound = np.minimum(points, points[i]).sum(axis=1)
        want = np.flatnonzero(185 * bound >= 85 * (sizes + sizes[i]))
        assert sorted(tree.search(points[i], sizes[i], 85, 100)) == want.tolist()


@pytest.mark.parametrize(("num", "den"), [(85, 100), (80, 100), (50, 100)])
def test_linking_sets_share_an_announcement(num, den):
    rng = np.random.default_rng(3)
    for n in [*range(1, 40), 100, 513, 2000]:
        a = np.unique(rng.integers(0, 2**63, n, dtype=np.uint64))
        for _ in range(4):
            drop = rng.integers(0, max(1, n // 5) + 1)
            b = np.unique(np.concatenate([a[: n - drop], rng.integers(0, 2**63, rng.integers(0, max(1, n // 6) + 1), dtype=np.uint64)]))
            both = len(np.intersect1d(a, b))
            if den * both >= num * (len(a) + len(b) - both) and not np.array_equal(a, b):
                assert len(np.intersect1d(J.announcements(a, num, den), J.announcements(b, num, den)))


def test_components_of_a_long_chain_and_a_star(spark):
    edges = [(i, i + 1) for i in range(60)] + [(100, k) for k in range(101, 140)] + [(200, 200)]
    got = {r.node: r.label for r in connected_components(spark.createDataFrame(edges, "a long, b long")).collect()}
    assert got == {**{i: 0 for i in range(61)}, **{k: 100 for k in range(100, 140)}}


def test_exact_groups_equal_brute_force(spark):
    rows = [(5, "a b c"), (2, "abc"), (9, "a  b c "), (7, "ab\tc\n "), (1, "ABC"), (4, None), (3, ""), (8, " "), (None, "abc"), (6, "ab\x0bc\x0c\r")]
    got = {r.doc_id: (r.keep_id, r.group_size, r.kept, r.text_sha256) for r in exact_groups(frame(spark, rows)).collect()}
    norm = lambda t: re.sub(r"[\x20\x09-\x0D]", "", t or "")
    for i, t in rows:
        group = [(j, u) for j, u in rows if norm(u) == norm(t)]
        keep = min(group, key=lambda x: (-len(x[1] or ""), x[0] is None, x[0] or 0))[0]
        assert got[i] == (keep, len(group), keep == i, hashlib.sha256(norm(t).encode()).hexdigest())
    assert exact_groups(frame(spark, [])).count() == 0
    assert sorted(r.doc_id for r in drop_copies(frame(spark, [r for r in rows if r[0] is not None])).collect()) == sorted({v[0] for k, v in got.items() if k is not None and v[0] is not None})


def test_digest_index_persists_and_appends(spark, tmp_path):
    path = f"file://{tmp_path}/index"
    first = DigestIndex(spark, path, 4).add(frame(spark, [(10, "a b"), (11, "ab"), (12, "c")]))
    assert {r.doc_id: r.kept for r in first.collect()} == {10: True, 11: False, 12: True}
    again = DigestIndex(spark, path, 4)
    second = again.add(frame(spark, [(1, "a b   "), (2, "d"), (3, "D")]))
    assert {r.doc_id: (r.keep_id, r.kept) for r in second.collect()} == {1: (10, False), 2: (2, True), 3: (3, True)}
    assert again.rows().count() == 4
    plan = again.rows().join(again.rows().select("digest").hint("merge"), "digest", "left_anti")._jdf.queryExecution().toString()
    assert "SortMergeJoin" in plan and "Exchange" not in plan


def test_drop_copies_leaves_one_row_a_text(spark):
    for rows, want in (
        ([(1, "abc"), (None, "abc"), (None, "abc")], [(1, "abc")]),
        ([(1, "abc"), (1, "a b c"), (1, "abc")], [(1, "a b c")]),
        ([(None, "x"), (None, "x"), (None, "x y")], [(None, "x"), (None, "x y")]),
        ([(2, None), (1, ""), (3, " ")], [(3, " ")]),
        ([(5, "q r"), (5, "q r"), (5, "q r"), (4, "qr")], [(5, "q r")]),
    ):
        got = drop_copies(frame(spark, rows))
        assert got.columns == ["doc_id", "text", "n", "label"]
        assert sorted(((r.doc_id, r.text) for r in got.collect()), key=str) == sorted(want, key=str), rows
    assert drop_copies(frame(spark, [])).count() == 0
    kept = exact_groups(frame(spark, [(1, "abc"), (1, "a b c"), (None, "abc")])).collect()
    assert sorted(r.kept for r in kept) == [False, False, True] and {r.group_size for r in kept} == {3}


def sentences_of(text):
    """(words, start, end) of each sentence, by the documented rule."""
    out, start = [], None
    found = list(re.finditer(r"[^\x20\x09-\x0D]+", text or ""))
    group = []
    for k, m in enumerate(found):
        group.append(m)
        gap = text[m.end() : found[k + 1].start()] if k + 1 < len(found) else "\n"
        tail = m.group().rstrip("\"')]}") if len(m.group().rstrip("\"')]}")) >= len(m.group()) - 3 else m.group()[: len(m.group()) - 3]
        if "\n" in gap or (tail or m.group()[:1])[-1:] in ".!?":
            out.append(group)
            group = []
    return out


def brute_spans(rows, k=3, words=25):
    first, cover = {}, {}
    lowered = lambda g: tuple("".join(c.lower() if "A" <= c <= "Z" else c for c in m.group()) for m in g)
    for i, t in sorted((r for r in rows if r[0] is not None), key=lambda r: r[0]):
        s = [lowered(g) for g in sentences_of(t)]
        cover[i] = set()
        for a in range(len(s)):
            for n in range(1, k + 1):
                if a + n > len(s):
                    break
                run = tuple(w for g in s[a : a + n] for w in g)
                if n < k and len(run) < words:
                    continue
                if first.setdefault((n, run), (i, a)) != (i, a):
                    cover[i] |= set(range(a, a + n))
    return {i: len(c) for i, c in cover.items()}


def test_spans_equal_brute_force(spark):
    rng = random.Random(4)
    bank = [" ".join(f"s{i}w{j}" for j in range(rng.choice([2, 3, 9, 30]))) + rng.choice([".", "!", "?", '."', "\n"]) for i in range(12)]
    rows = [(i, " ".join(rng.choice(bank) for _ in range(rng.randrange(0, 9)))) for i in range(40)] + [(90, None), (91, ""), (None, " ".join(bank))]
    got = {r.doc_id: r for r in drop_repeated_spans(frame(spark, rows)).collect()}
    assert {i: r.n_removed for i, r in got.items() if i is not None} == brute_spans(rows)
    assert got[None].n_removed == 0 and got[90].text is None
    kept = got[0]
    assert kept.text == dict(rows)[0] or kept.n_removed


def brute_all_spans(rows, k=3, words=25, places=False):
    """Removed sentences by document when every run of 1 to k sentences that is k long or holds the words counts."""
    seen, cover = {}, {}
    for i, t in sorted((r for r in rows if r[0] is not None), key=lambda r: r[0]):
        s = [tuple(m.group().lower() for m in g) for g in sentences_of(t)]
        cover[i] = set()
        for a in range(len(s)):
            for n in range(1, min(k, len(s) - a) + 1):
                run = sum(s[a : a + n], ())
                if (n == k or len(run) >= words) and seen.setdefault((n, run), (i, a)) != (i, a):
                    cover[i] |= set(range(a, a + n))
    return cover if places else {i: len(c) for i, c in cover.items()}


@pytest.mark.parametrize("seed", [4, 5])
def test_all_spans_equal_brute_force(spark, seed):
    rng = random.Random(seed)
    bank = [" ".join(f"s{i}w{j}" for j in range(rng.choice([2, 3, 9, 30]))) + rng.choice([".", "!", "?", '."', "\n"]) for i in range(12)]
    rows = [(i, " ".join(rng.choice(bank) for _ in range(rng.randrange(0, 9)))) for i in range(40)]
    got = {r.doc_id: r for r in drop_repeated_spans(frame(spark, rows)).collect()}
    cover = brute_all_spans(rows, places=True)
    assert {i: r.n_removed for i, r in got.items()} == {i: len(c) for i, c in cover.items()}
    for i, text in rows:
        stay = [" ".join(m.group() for m in g) for k, g in enumerate(sentences_of(text)) if k not in cover[i]]
        assert got[i].text.split() == " ".join(stay).split()


def test_rows_repeating_an_id_are_cut_by_their_own_text(spark):
    passage = "Here stand ten words that come again and again today. Then some more of them follow. And a third one."
    rows = [(1, passage), (2, "Alone. " + passage + " Own end."), (2, "Short."), (2, "A b c d. Never seen before in any text. Nor this one."), (3, passage), (3, passage)]
    got = sorted((r.doc_id, r.n_removed, r.text) for r in drop_repeated_spans(frame(spark, rows)).collect())
    assert got == [(1, 0, passage), (2, 0, rows[3][1]), (2, 0, "Short."), (2, 3, "Alone. Own end."), (3, 3, ""), (3, 3, "")]


def test_very_long_text_and_ties(spark):
    line = " ".join(f"z{j}" for j in range(30)) + ". "
    own = "".join(f"Sentence number {i} of the long text with its own words {i * 7}. " for i in range(20_000))
    rows = [(1, own + line), (2, line + "Own end."), (3, line + line)]
    got = {r.doc_id: (r.n_sentences, r.n_removed) for r in drop_repeated_spans(frame(spark, rows)).collect()}
    assert got == {1: (20_001, 0), 2: (2, 1), 3: (2, 2)}


@pytest.mark.parametrize("sizes", [(40, 15), (27, 24), (15, 40), (5, 24)])
def test_two_sentences_go_whole_whichever_is_long(spark, sizes):
    passage = " ".join(" ".join(f"p{n}w{j}" for j in range(n)) + "." for n in sizes)
    rows = [(i, f"Own start {i}. {passage} Own tail {i}.") for i in (1, 2, 3)]
    got = {r.doc_id: r for r in drop_repeated_spans(frame(spark, rows)).collect()}
    assert [got[i].n_removed for i in (1, 2, 3)] == [0, 2, 2]
    assert [got[i].n_words_removed for i in (1, 2, 3)] == [0, sum(sizes), sum(sizes)]
    assert got[2].text == "Own start 2. Own tail 2."


def test_long_passages_across_documents_are_removed(spark):
    passage = " ".join(f"p{i}" for i in range(55)) + "."
    rows = [(1, f"Own one. {passage} Tail one."), (2, f"Quite other start. {passage} Other tail."), (3, "Nothing shared here. At all. Really."), (4, passage)]
    got = {r.doc_id: r for r in drop_repeated_spans(frame(spark, rows)).collect()}
    assert [got[i].n_removed for i in (1, 2, 3, 4)] == [0, 1, 0, 1]
    assert "p7" not in got[2].text and got[2].text.startswith("Quite other start.") and got[2].first_ids == [1]
    assert drop_repeated_spans(frame(spark, [])).count() == 0


def test_a_written_table_leaves_no_shuffle_files_and_shares_of_cells_give_the_same_classes(spark):
    import glob
    import time

    from frontier.llm.kit import CLEANUP, materialize

    roots = [f.getAbsolutePath() for f in spark._jvm.org.apache.spark.SparkEnv.get().blockManager().diskBlockManager().localDirs()]
    files = lambda: {f for r in roots for f in glob.glob(f"{r}/*/shuffle_*.data")}
    before, held = files(), spark.conf.get(CLEANUP, "false")
    materialize(spark.range(1000).selectExpr("id % 7 AS k").groupBy("k").count(), "files")
    until = time.time() + 10
    while files() - before and time.time() < until:
        time.sleep(0.1)
    assert not files() - before and spark.conf.get(CLEANUP, "false") == held
    docs = frame(spark, [(i, " ".join(f"w{(i % 5) * 100 + j + (500 + i if j == 50 else 0)}" for j in range(90))) for i in range(40)])
    rows = lambda n: sorted(map(tuple, J.jaccard_classes(docs, cell_shares=n).select("doc_id", "n_shingles", "component_id").collect()))
    assert rows(1) == rows(4) and len({r[2] for r in rows(4)}) == 5


def test_the_jaccard_join_holds_one_copy_of_the_announcements(spark, monkeypatch):
    """Points and cells take no second copy of the whole profile, on disk or in a shuffle."""
    import os

    folder = shared_dir(spark).removeprefix("file://")
    size = lambda: sum(os.path.getsize(f"{d}/{f}") for d, _, names in os.walk(folder) for f in names if f.endswith(".parquet"))
    base, held, real = size(), {}, J.materialize

    def measured(df, tag):
        out = real(df, tag)
        held[tag] = max(held.get(tag, 0), size() - base)
        return out

    monkeypatch.setattr(J, "materialize", measured)
    rng = random.Random(5)
    rows = [(i, " ".join(f"w{rng.randrange(9000)}" for _ in range(150))) for i in range(1500)]
    rows += [(2000 + i, t) for i, t in rows[:20]] + [(3000 + i, t + " more") for i, t in rows[:30]]
    got = {r.doc_id: r.component_id for r in J.jaccard_classes(frame(spark, rows), links_too=False).collect()}
    assert got == {i: i % 1000 if i >= 2000 else i for i, _ in rows}
    assert max(held.values()) < 1.75 * held["jaccard-profile"], held


def test_few_rows_beside_those_asked_for_are_dealt_out(spark):
    rows, ids = spark.range(-20_000, 20_000).withColumnRenamed("id", "doc_id"), spark.range(0, 2000).selectExpr("id * 20 - 20000 AS doc_id")
    for words, most in ((1 << 20, 2000 + 38_000 // 8), (1, 40_000), (4, 40_000)):
        got = {r.doc_id for r in likely_among(rows, ids, most_words=words).collect()}
        assert {r.doc_id for r in ids.collect()} <= got and len(got) <= most
    assert likely_among(rows, ids.limit(0)).count() == 0
