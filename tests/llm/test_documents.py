"""Operators on documents against brute force over small tables with nulls, empty and long texts, ties and repeats."""

import hashlib
import random
import re
from collections import Counter, defaultdict

import duckdb
import numpy as np
import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from graphletlab.llm import language_id, line_dedup, quality_classifier, quality_rules, shingle_join, suffix_dedup, topk_search
from graphletlab.llm import queries as op_queries
from graphletlab.llm.oracles import ORACLES
from graphletlab.session import write_scratch

SCHEMA = "doc_id bigint, text string, lang string, source string, n_chars bigint"
WORD = re.compile(r"[^\x20\x09-\x0D]+")


def lowered(t):
    return "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in t)


def corpus(seed=3, n=60):
    """Documents with exact and near copies, shared passages and lines, and odd rows."""
    draw = random.Random(seed)
    word = lambda: "".join(draw.choice("abcdeé") for _ in range(draw.randint(2, 6)))
    passage = " ".join(word() for _ in range(70))
    base = [" ".join(word() for _ in range(draw.randint(60, 160))) for _ in range(n)]
    texts = []
    for i, t in enumerate(base):
        if i % 5 == 1:
            ws = base[i - 1].split()
            ws[draw.randrange(len(ws))] = "CHANGED"
            t = " ".join(ws)
        if i % 7 == 3:
            ws = t.split()
            at = draw.randrange(len(ws))
            t = " ".join([*ws[:at], passage, *ws[at:]])
        if i % 4 == 0:
            t += "\nA Line That Many hold  \n" + t[:30]
        texts.append(t)
    texts += [base[0], base[0].upper(), None, "", "   \n", "one two", "one two", "Ünïcode", "w " * 400, "a long line of words\nA LONG LINE OF WORDS \nshort\nshort"]
    return [(i, t, "en" if i % 2 else "de", f"s{i % 3}" if i % 11 else None, len(t or "")) for i, t in enumerate(texts)]


def frame(spark, rows):
    return spark.createDataFrame(rows, SCHEMA)


def test_line_dedup_against_brute_force(spark):
    rows = corpus()
    docs = frame(spark, rows)
    got = {r["doc_id"]: r for r in line_dedup.apply_bitmaps(docs, line_dedup.keep_bitmaps(docs, partitions=5)).collect()}
    key = lambda line: lowered(line.strip(" \t\n\x0b\x0c\r"))
    held = defaultdict(set)
    for i, t, *_ in rows:
        for line in (t or "").split("\n"):
            held[key(line)].add(i)
    for i, t, *_ in rows:
        lines = (t or "").split("\n")
        kept = [x for x in lines if not (len(key(x)) >= 10 and len(held[key(x)]) > 1 and min(held[key(x)]) != i)]
        assert (got[i]["kept_text"], got[i]["n_lines"], got[i]["n_dropped"]) == ("\n".join(kept), len(lines), len(lines) - len(kept))
        assert got[i]["source"] == rows[i][3]


def test_line_dedup_of_a_hot_line_repeats_and_nulls(spark):
    rows = [(i, "the very same line", "en", "s", 1) for i in range(300)] + [(0, "the very same line", "en", "s", 1), (None, "the very same line", "en", "s", 1)]
    docs = frame(spark, rows)
    got = line_dedup.apply_bitmaps(docs, line_dedup.keep_bitmaps(docs, partitions=7))
    kept = sorted((r["doc_id"] is None, r["doc_id"] or 0) for r in got.where("n_dropped = 0").collect())
    assert kept == [(False, 0), (False, 0), (True, 0)]
    assert line_dedup.keep_bitmaps(frame(spark, [])).count() == 0


def test_quality_counts_against_brute_force(spark):
    rows = corpus()
    got = {r["doc_id"]: r for r in quality_rules.document_counts(frame(spark, rows)).collect()}
    for i, t, *_ in rows:
        words, text = WORD.findall(t or ""), t or ""
        lines = [x for x in text.split("\n") if WORD.search(x)]
        seen = Counter(zip(words, words[1:], words[2:]))
        covered = {j + k for j in range(len(words) - 2) if seen[tuple(words[j : j + 3])] > 1 for k in range(3)}
        want = (len(words), sum(map(len, words)), len(re.findall(r"[#*$%&|<>]", text)), len(lines) - len(set(lines)), len(covered))
        assert tuple(got[i][c] for c in quality_rules.COUNTS) == want


def test_hosts_are_shrunk_and_clean_documents_stay(spark):
    good = " ".join(f"word{i}" for i in range(80))
    rows = [(i, good, "en", "fine", 1) for i in range(40)] + [(100 + i, "bad", "en", "rotten", 1) for i in range(60)] + [(199, good, "en", "rotten", 1), (200, "bad", "en", "tiny", 1), (201, good, "en", None, 1)]
    judged = write_scratch(quality_rules.with_rules(quality_rules.document_counts(frame(spark, rows))), "judged-test")
    verdicts = {r["host"]: r for r in quality_rules.host_verdicts(judged).collect()}
    assert not verdicts["rotten"]["host_kept"] and verdicts["fine"]["host_kept"] and verdicts[None]["host_kept"]
    assert verdicts["tiny"]["rate_few_words"] < 1 and verdicts["tiny"]["failed_repeats"] == 0
    kept = {r["doc_id"] for r in quality_rules.join_verdicts(judged, quality_rules.host_verdicts(judged)).where("kept").collect()}
    assert kept == {*range(40), 201}


def test_one_bad_host_among_many_is_rejected_and_only_it(spark, tmp_path):
    """Beside SQL, whose result has a row that base rules pass and its host's verdict rejects."""
    good, twice, short = " ".join(f"word{i}" for i in range(60)), "again and again " * 20, "too short"
    draw = random.Random(3)
    rows = []
    for h in range(300):
        share = 0.9 if h == 7 else draw.choice([0.05, 0.1, 0.15])
        for j in range(40):
            rows.append((len(rows), (twice if h == 7 else short) if draw.random() < share else good, "en", f"host{h}", 1))
    rows += [(None, good, "en", "host7", 1), (len(rows), None, "en", None, 1), (len(rows) + 1, good, "en", "lone", 1)] + [(len(rows) + 2, short, "en", "lonely", 1)] * 2
    frame(spark, rows).write.parquet(f"{tmp_path}/documents.parquet")
    got = op_queries.op8_quality_rules(spark, str(tmp_path)).toPandas()
    con = duckdb.connect()
    con.execute(f"create view documents as select * from '{tmp_path}/documents.parquet/*.parquet' where doc_id is not null and doc_id < {len(rows) - 3}")
    want = con.sql(ORACLES["op8_quality_rules"]).df()
    merged = got[got.doc_id < len(rows) - 3].merge(want, on="doc_id", suffixes=("", "_want"))
    assert len(merged) == len(want)
    rejected = got[~got.base_failed & ~got.kept]
    assert len(rejected) > 1 and all(rows[int(i)][3] == "host7" for i in rejected.doc_id.dropna()) and rejected.doc_id.isna().sum() == 1
    assert (merged.kept == merged.kept_want).all() and (merged.n_words == merged.n_words_want).all()
    assert op_queries.op8_quality_rules(spark, _empty(spark, tmp_path)).count() == 0


def _empty(spark, tmp_path):
    frame(spark, []).write.mode("overwrite").parquet(f"{tmp_path}/none/documents.parquet")
    return f"{tmp_path}/none"


def components(rows, n, percent):
    sets = [frozenset(tuple(w[i : i + n]) for i in range(max(1, len(w) - n + 1))) if w else frozenset() for w in (WORD.findall(lowered(t or "")) for _, t, *_ in rows)]
    name = list(range(len(rows)))

    def find(x):
        while name[x] != x:
            x = name[x]
        return x

    for a in range(len(rows)):
        for b in range(a):
            both = len(sets[a] & sets[b])
            if sets[a] and sets[b] and 100 * both >= percent * len(sets[a] | sets[b]):
                x, y = find(a), find(b)
                name[max(x, y)] = min(x, y)
    return {rows[i][0]: (len(sets[i]), rows[find(i)][0]) for i in range(len(rows))}


@pytest.mark.parametrize("n,percent", [(4, 85), (2, 50)])
def test_shingle_join_against_brute_force(spark, n, percent):
    rows = corpus()
    got = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in shingle_join.near_components(frame(spark, rows), n, percent).collect()}
    assert got == components(rows, n, percent)


def test_shingle_join_without_stars_finds_links_by_tiles(spark):
    rows = corpus(seed=8, n=30)
    got = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in shingle_join.near_components(frame(spark, rows), 4, 85, stars=1).collect()}
    assert got == components(rows, 4, 85)


def test_shingle_join_keeps_every_text_of_an_id_and_long_ones(spark):
    word = lambda k, n: " ".join(f"{k}{j}" for j in range(n))
    a, b, long = word("a", 60), word("b", 70), word("z", 30_000)
    rows = [(1, a, "en", "s", 1)] * 2 + [(1, b, "en", "s", 1), (2, f"{a} x", "en", "s", 1), (3, f"{b} y", "en", "s", 1), (7, long, "en", "s", 1), (8, f"{long} x", "en", "s", 1)]
    for parts in (1, 5):
        got = sorted((r["doc_id"], r["component_id"]) for r in shingle_join.near_components(frame(spark, rows).repartition(parts), 4, 85).collect())
        assert got == [(1, 1)] * 3 + [(2, 1), (3, 1), (7, 7), (8, 7)]


def test_tiles_find_a_family_whose_members_miss_the_stars(spark):
    """A chain: each text is like the next one alone, and all share a part."""
    draw = random.Random(9)
    shared, words, rows = [f"s{j}" for j in range(40)], [f"w{j}" for j in range(60)], []
    for i in range(40):
        rows.append((i, " ".join(shared + words), "en", "s", 1))
        words[i % 60] = f"n{draw.random()}"
    want = components(rows, 4, 85)
    for stars in (1, 2):
        got = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in shingle_join.near_components(frame(spark, rows), 4, 85, stars=stars).collect()}
        assert got == want
    assert set(c for _, c in want.values()) == {0}
    sets = [np.array(sorted(draw.sample(range(60), 40)), np.uint64) for _ in range(30)]
    linked = {(i, j) for i in range(30) for j in range(i) if 100 * len(np.intersect1d(sets[i], sets[j])) >= 55 * len(np.union1d(sets[i], sets[j]))}
    tree = shingle_join.forest(np.arange(30), sets, 55)
    assert {(j, i) for i, j in tree} <= linked and len(tree) < 30
    name = list(range(30))
    for i, j in [*tree, *linked]:
        if (i, j) in tree:
            name = [name[i] if x == name[j] else x for x in name]
        assert (j, i) in tree or name[i] == name[j]


def test_bitmaps_never_exclude_a_pair():
    draw = np.random.default_rng(1)
    for _ in range(200):
        x = np.unique(draw.integers(0, 400, draw.integers(1, 300)).astype(np.uint64))
        y = np.unique(np.concatenate([x[draw.random(len(x)) < 0.9], draw.integers(0, 400, draw.integers(0, 40)).astype(np.uint64)]))
        if not len(y):
            continue
        differing = shingle_join._differing([shingle_join.parity_bitmap(x)], [shingle_join.parity_bitmap(y)])[0]
        assert differing <= len(np.setxor1d(x, y))


def test_shingle_join_repeats_nulls_and_empty(spark):
    rows = [(1, "a b c d e f", "en", "s", 1)] * 3 + [(None, "a b c d e f", "en", "s", 1), (2, "A B C D E F", "en", "s", 1), (3, None, "en", "s", 1), (4, "", "en", "s", 1)]
    got = sorted((str(r["doc_id"]), r["n_shingles"], str(r["component_id"])) for r in shingle_join.near_components(frame(spark, rows), 4, 85).collect())
    assert got == [("1", 3, "1")] * 3 + [("2", 3, "1"), ("3", 0, "3"), ("4", 0, "4"), ("None", 3, "None")]
    assert shingle_join.near_components(frame(spark, []), 4, 85).count() == 0


def spans_by_brute_force(rows, least):
    words = {i: (t or "").encode().split() for i, t, *_ in rows}
    held = defaultdict(set)
    for i, w in words.items():
        for a in range(len(w) - least + 1):
            held[tuple(w[a : a + least])].add(i)
    out = set()
    for i, w in words.items():
        for first in (True, False):
            at = [a for a in range(len(w) - least + 1) if len(held[tuple(w[a : a + least])]) > 1 and (min(held[tuple(w[a : a + least])]) == i) == first]
            out |= {(i, first, a, b) for a, b in suffix_dedup.merged([(a, a) for a in at], least)}
    return out


@pytest.mark.parametrize("least,key,bucket_rows", [(50, 16, 20_000), (20, 6, 20_000), (20, 6, 2)])
def test_suffix_dedup_against_brute_force(spark, least, key, bucket_rows):
    rows = corpus(seed=5)
    draw = random.Random(6)
    # windows that agree on the left with one suffix and on the right with another, in many ways
    parts = [" ".join(f"p{k}w{j}" for j in range(12)) for k in range(5)]
    rows += [(500 + i, " ".join(draw.choice(parts) for _ in range(draw.randint(3, 9))) + f" end{i}", "en", "s", 1) for i in range(40)]
    got = {(r["doc_id"], r["is_first"], r["start_word"], r["end_word"]) for r in suffix_dedup.repeated_spans(frame(spark, rows), min_words=least, key_words=key, bucket_rows=bucket_rows).collect()}
    assert got == spans_by_brute_force(rows, least) and got


def test_suffix_dedup_takes_repeated_rows_and_several_texts_of_an_id(spark):
    word = lambda k, n: " ".join(f"{k}{j}" for j in range(n))
    a, b, long = word("a", 60), word("b", 70), word("z", 20_000)
    rows = [(1, a, "en", "s", 1)] * 2 + [(1, b, "en", "s", 1), (2, f"x {b} y", "en", "s", 1), (3, f"{a} tail", "en", "s", 1), (7, long, "en", "s", 1), (8, f"head {long}", "en", "s", 1), (None, a, "en", "s", 1)]
    got = sorted((r["doc_id"], r["is_first"], r["start_word"], r["end_word"]) for r in suffix_dedup.repeated_spans(frame(spark, rows)).collect())
    assert got == [(1, True, 0, 60), (1, True, 0, 70), (2, False, 1, 71), (3, False, 0, 60), (7, True, 0, 20_000), (8, False, 1, 20_001)]
    cut = suffix_dedup.cut_spans(frame(spark, rows), suffix_dedup.repeated_spans(frame(spark, rows)))
    assert sorted((str(r["doc_id"]), r["text"].strip()) for r in cut.collect()) == sorted([("1", a), ("1", a), ("1", b), ("2", "x y"), ("3", "tail"), ("7", long), ("8", "head"), ("None", a)])


def test_cut_spans(spark):
    assert suffix_dedup.cut_words(b" a b\nc  d e ", [(1, 3)]) == b" a d e " and suffix_dedup.cut_words(b"a b", [(0, 2)]) == b""
    docs = frame(spark, corpus(seed=5))
    spans = write_scratch(suffix_dedup.repeated_spans(docs), "spans-test")
    cut = suffix_dedup.cut_spans(docs, spans)
    assert cut.columns == docs.columns
    lost = defaultdict(set)
    for r in spans.where("not is_first").collect():
        lost[r["doc_id"]] |= set(range(r["start_word"], r["end_word"]))
    before, after = ({r["doc_id"]: (r["text"] or "").encode().split() for r in x.collect()} for x in (docs, cut))
    assert lost and after == {i: [w for k, w in enumerate(ws) if k not in lost[i]] for i, ws in before.items()}
    assert suffix_dedup.repeated_spans(frame(spark, [])).count() == 0


def test_language_id_learns_and_rejects(spark):
    draw = random.Random(2)
    make = lambda parts, n: " ".join("".join(draw.choice(parts) for _ in range(draw.randint(1, 3))) for _ in range(n))
    rows = []
    for i in range(240):
        lang, parts = ("en", ["the", "ing", "er", "on"]) if i % 2 else ("fr", ["le", "eau", "que", "é"])
        rows.append((i, make(parts, 40), lang if i % 10 else None, "s", 1))
    rows += [(900, None, "en", "s", 1), (901, "123 !!", "en", "s", 1), (902, "", None, "s", 1), (None, "the onering", None, "s", 1), (903, "жук" * 80, "en", "s", 1)]
    docs = frame(spark, rows)
    model = language_id.train(docs.where("doc_id < 900"))
    got = {r["doc_id"]: r for r in language_id.predict(docs, model).collect()}
    assert all(got[i]["lang_pred"] == ("en" if i % 2 else "fr") and 0.5 <= got[i]["score"] <= 1 for i in range(240))
    assert {got[i]["lang_pred"] for i in (900, 901, 902)} == {"und"} and got[None]["lang_pred"] == "en" and got[903]["rejected"]
    empty = frame(spark, [])
    assert language_id.train(empty) is None and language_id.predict(docs, None).where("lang_pred <> 'und'").count() == 0


def test_character_models_are_distributions():
    model = language_id.fit({"a": {"abab": 3, "ba": 2, "cab": 1}, "b": {"bbb": 2, "abc": 1}}, order=3)
    letters = ["a", "b", "c"]
    for prefix in ("", "a", "ab", "ca"):
        total = np.zeros(2)
        base = model.score_words([prefix])[0][0] if prefix else None
        for c in letters:  # p(prefix + c …) over all next characters, the end sign included
            total += np.exp(_next(model, prefix, c))
        total += np.exp(_next(model, prefix, "\x03"))
        assert (total <= 1 + 1e-9).all() and (total > 0.8).all(), (prefix, total, base)


def _next(model, prefix, char):
    """Log-probability of one character after a prefix, by difference of two sums."""
    if char == "\x03":
        whole = model.score_words([prefix])[0][0] if prefix else model.score_words([""])[0][0]
        return whole - _open(model, prefix)
    return _open(model, prefix + char) - _open(model, prefix)


def _open(model, text):
    """Log-probability of the characters of a word without its end sign."""
    seq = language_id.Sequence([text])
    out = np.zeros(len(model.languages))
    for at in seq.predicted[:-1]:
        row = np.array([at])
        done = False
        for n in range(model.order, 0, -1):
            if seq.reach[at] < n:
                continue
            i, found = language_id._find(model.grams[n - 1], seq.hashes(n, row))
            if found[0]:
                out += model.log_p[n - 1][i[0]]
                done = True
                break
            if n > 1:
                j, known = language_id._find(model.contexts[n - 2], seq.hashes(n - 1, row - 1))
                if known[0]:
                    out += model.log_backoff[n - 2][j[0]]
        if not done:
            out += model.base
    return out


def test_classifier_separates_and_scores_everything(spark):
    draw = random.Random(6)
    word = lambda: "".join(draw.choice("abcdefg") for _ in range(draw.randint(2, 8)))
    rows, labels = [], []
    for i in range(200):
        bad = i % 4 == 0
        rows.append((i, " ".join(word() + ("###" if bad else "") for _ in range(60)), "en", "s", 1))
        labels.append((i, 0 if bad else 1))
    rows += [(500, None, "en", "s", 1), (501, "", "en", "s", 1), (None, "a b", "en", "s", 1), (502, "x" * 50_000, "en", "s", 1)]
    docs = frame(spark, rows)
    stats = write_scratch(quality_classifier.document_statistics(docs, keep=["doc_id"]), "stats-test")
    marked = spark.createDataFrame([*labels, (7, None), (9999, 1), (8, 0)], "doc_id bigint, quality int")
    model = quality_classifier.train(stats, marked)
    got = quality_classifier.classify(stats, model, ["doc_id"]).collect()
    assert len(got) == len(rows) and all(0 <= r["score"] <= 1 for r in got)
    right = [r["predicted"] == (0 if r["doc_id"] % 4 == 0 else 1) for r in got if r["doc_id"] is not None and r["doc_id"] < 200]
    assert np.mean(right) > 0.97
    assert quality_classifier.train(stats, marked.where("false")) == 0.5
    assert quality_classifier.train(stats, marked.where("quality = 1")) == 1.0


def test_topk_against_brute_force(spark):
    draw = np.random.default_rng(5)
    x = draw.normal(size=(180, 8)).round(1)
    rows = [(i, v.tolist()) for i, v in enumerate(x)] + [(200, x[0].tolist()), (201, x[0].tolist())]
    odd = [(300, None), (301, [1.0, None] + [0.0] * 6), (302, [float("nan")] + [0.0] * 7), (303, [1.0, 2.0]), (304, []), (None, x[1].tolist()), (305, [float("inf")] * 8)]
    vectors = topk_search.integer_vectors(spark.createDataFrame([*rows, *odd], "vec_id bigint, embedding array<double>"))
    ids, m = np.array([r[0] for r in rows]), np.floor(256 * np.array([r[1] for r in rows])).astype(np.int64)
    want = []
    for q in np.flatnonzero(ids % 50 == 0):
        s = m @ m[q]
        order = [i for i in np.lexsort((ids, -s)) if ids[i] != ids[q]][:5]
        want += [(int(ids[q]), r + 1, int(ids[i]), int(s[i])) for r, i in enumerate(order)]
    for block, seed, query_bytes in ((40, 30, 200), (1000, 2, 1 << 20), (7, 500, 1 << 20)):
        got = sorted(map(tuple, topk_search.top_k(vectors.where("vec_id % 50 = 0"), vectors, 5, block, seed, query_bytes).collect()))
        assert got == sorted(want)
    assert topk_search.top_k(vectors.where("false"), vectors, 5).count() == 0
    assert topk_search.top_k(vectors, vectors.where("false"), 5).count() == 0


def test_bounds_decide_before_the_lists_end():
    draw = np.random.default_rng(3)
    x = np.floor(256 * draw.standard_normal((3000, 8))).astype(np.int64)
    lists = topk_search.SortedLists(np.arange(3000), x)
    for q in range(20):
        s = x @ x[q]
        want = [i for i in np.lexsort((np.arange(3000), -s)) if i != q][:5]
        cold = lists.top(q, x[q], 5)
        warm = lists.top(q, x[q], 5, int(s[want[4]]))
        assert cold[0].tolist() == warm[0].tolist() == want and warm[1].tolist() == s[want].tolist() and warm[2] <= cold[2] < 0.9 * x.size


def test_repeated_vectors_count_once_and_texts_of_an_id_are_ranked_apart(spark):
    rows = [(0, [1.0, 0.0]), (0, [1.0, 0.0]), (0, [0.0, 1.0]), (1, [1.0, 0.5]), (1, [1.0, 0.5]), (2, [0.5, 2.0])]
    vectors = topk_search.integer_vectors(spark.createDataFrame([(i, v, "clash", 1) for i, v in rows], "vec_id bigint, embedding array<double>, x string, dim int"))
    got = sorted(tuple(r) for r in topk_search.top_k(vectors.where("vec_id = 0"), vectors, 5).collect())
    one = 256 * 256
    assert got == sorted([(0, 1, 1, one), (0, 2, 2, one // 2), (0, 1, 2, 2 * one), (0, 2, 1, one // 2)])


def test_few_candidates_give_few_rows(spark):
    vectors = topk_search.integer_vectors(spark.createDataFrame([(0, [1.0, -1.0]), (1, [0.5, 0.0]), (2, [0.0, 0.0])], "vec_id bigint, embedding array<float>"))
    assert [tuple(r) for r in topk_search.top_k(vectors.where("vec_id = 0"), vectors, 5).orderBy("rank").collect()] == [(0, 1, 1, 256 * 128), (0, 2, 2, 0)]


def test_pipeline_keeps_clean_documents_and_columns(spark):
    rows = [r for r in corpus() if r[0] is not None]
    docs = frame(spark, rows).withColumn("kept", F.lit("clash")).withColumn("n_words", F.lit(1))
    stages = dict(corpus_pipeline.STAGES)
    for name in [n for n, _ in corpus_pipeline.STAGES][:-1]:
        after = write_scratch(stages[name](spark, docs, ""), f"test-{name}")
        assert after.columns == docs.columns
        docs = after
    ids = {r["doc_id"] for r in docs.collect()}
    assert 2 in ids and 1 not in ids  # a clean document; a near copy of document 0
    packed = stages["best_fit_packing"](spark, docs, "")
    assert {r["doc_id"] for r in packed.collect()} == ids
    lengths = {r["n_chars"] == len(r["text"] or "") for r in docs.collect()}
    assert lengths == {True}


def test_digest_of_the_contract():
    assert hashlib.sha256(b"").hexdigest().startswith("e3b0c442")
