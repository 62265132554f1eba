"""Substring dedup: repeated runs of lines, and passages wherever they stand, against brute force over all lines and windows."""

import numpy as np
import pytest

from sessionsim.llm import lines, words
from test_operators import AWKWARD, SCHEMA, naive_repeats, texts

RUN = " ".join(f"w{i}" for i in range(60))
LINE = " ".join(f"line{i}" for i in range(26))
SHORT = [f"short line number {i} of seven words" for i in range(6)]
ROWS = [
    (1, f"opening words {RUN} and an ending of its own\nsame line of five words\nles."), (2, f"other start\nquite another {RUN.upper()} tail\nles.\nx"), (3, "head " + RUN.replace(" ", "\n", 30)),
    (4, " ".join(RUN.split()[:49])), (5, "same line of five words\nless\n" + " ".join(RUN.split()[5:55])), (None, RUN), (None, LINE), (6, None), (7, ""),
    (8, LINE), (9, f"{LINE}\nkept {LINE}\n \t{LINE.title()}  \nend"), (9, f"{LINE}\n{LINE}"), (10, "\n".join(SHORT)), (11, "a\n" + "\n\n".join(SHORT[:4]) + "\nb"), (12, "\n".join(SHORT[:3]) + "\nc\n" + "\n".join(SHORT[3:])),
    (13, "\n".join([SHORT[5], "own words"] + [SHORT[0]] * 5)), (14, "日本語" * 30 + "\nkeeps this"), (15, "日本語" * 30), (16, f"{RUN} {RUN}\u00a0{RUN}"), (17, "İ " + RUN.replace("w", "İ")), (18, "x" * 3_000_000 + f" {RUN}"),
]


def got(df, **options):
    return sorted((str(r.doc_id), r.text, [(s.start, s.stop) for s in r.removed]) for r in lines.substring_dedup(df, **options).collect())


@pytest.mark.parametrize("options", [{}, {"run_words": 1}, {"run_words": 10**6}, {"length": 7}, {"length": 10**6, "run_words": 5}])
def test_equals_brute_force(spark, small, options):
    frame = spark.createDataFrame(ROWS, "doc_id bigint, text string")
    docs = spark.read.parquet(f"{small}/documents.parquet").select("doc_id", "text")
    for df in (frame, docs):
        assert got(df, **options) == naive_repeats(texts(df), **options)


def test_defined_cases(spark):
    frame = spark.createDataFrame(ROWS, "doc_id bigint, text string")
    by = {(i, t) for i, t, _ in got(frame)}
    assert ("2", "other start\nquite another tail\nles.\nx") in by and ("3", "head ") in by and ("4", ROWS[3][1]) in by and ("None", RUN) in by
    assert ("11", "a\nb") in by and ("12", ROWS[14][1]) in by  # four short lines in a row are a block, three are not
    assert got(frame.limit(0)) == []


def test_columns_travel_whatever_their_names(spark):
    clash = "doc_id bigint, text string, n_chars int, body string, `lines` int, windows int, row string, `lines hash` int, `a.b` int"
    frame = spark.createDataFrame([(i, t, -1, "b", 1, 2, "r", 3, 4) for i, t in ROWS], clash)
    out = lines.without_repeats(frame)
    assert out.columns == frame.columns
    rows = out.collect()
    assert sorted((str(r.doc_id), r.text) for r in rows) == [(i, t) for i, t, _ in naive_repeats(texts(frame))]
    assert all(r.n_chars == len(r.text) and r[3:] == ("b", 1, 2, "r", 3, 4) for r in rows)
    assert lines.without_repeats(spark.createDataFrame([], SCHEMA)).count() == 0


def test_awkward_rows(spark):
    frame = spark.createDataFrame([(i, t) for i, t in AWKWARD], "doc_id bigint, text string")
    assert got(frame) == naive_repeats(texts(frame))


def test_word_hashes_do_not_depend_on_place_or_block():
    rng = np.random.default_rng(1)
    texts_ = [" ".join("".join(rng.choice(list("abé日 \n\tZ"), size=rng.integers(0, 9))) for _ in range(rng.integers(0, 40))) for _ in range(60)] + ["", " ", "x" * 70_000]
    whole, cut_up = words.Words.of(texts_), words.Words.of(texts_, block=16)
    assert (whole.hashes == cut_up.hashes).all()
    split = [t.encode().lower().split() if t.isascii() else [w for w in __import__("re").split("[\x20\x09-\x0D]+", t.lower()) if w] for t in texts_]
    split = [[w.decode() if isinstance(w, bytes) else w for w in s] for s in split]
    assert [len(s) for s in split] == np.diff(whole.starts).tolist()
    flat = [w for s in split for w in s]
    number = {}
    for w, h in zip(flat, whole.hashes.tolist(), strict=True):
        assert number.setdefault(w, h) == h
    assert len(set(number.values())) == len(number)
    assert [i for i, s in enumerate(split) for _ in s] == whole.text.tolist()


def written(monkeypatch):
    """The tables that a run writes on its way."""
    held, cut = [], lines.cut
    monkeypatch.setattr(lines, "cut", lambda df: held.append(cut(df)) or held[-1])
    return held


def test_a_run_of_one_word_pair_is_not_a_row_for_each_of_its_windows(spark, monkeypatch):
    rng = np.random.default_rng(3)
    own = lambda: " ".join(f"own{x}" for x in rng.integers(0, 10**9, size=30))
    rows = [(i, f"{own()} {'so on ' * (250 + i)}{own()} {'la ' * 120}{own()}") for i in range(24)]
    frame = spark.createDataFrame(rows, "doc_id bigint, text string")
    held = written(monkeypatch)
    assert got(frame) == naive_repeats(texts(frame))
    words_ = sum(len(t.split()) for _, t in rows)
    assert all(t.count() < words_ / 4 for t in held)  # before: one row for each window of the runs whose ends differ


def test_rows_given_many_times_are_not_multiplied(spark, monkeypatch):
    texts_ = [(1, f"one {RUN} two"), (2, f"three {RUN} four"), (3, f"five {RUN} six")]
    most = []
    for copies in (5, 20):
        frame = spark.createDataFrame(texts_[:1] + texts_[1:] * copies, "doc_id bigint, text string")
        with monkeypatch.context() as m:
            held = written(m)
            assert got(frame) == naive_repeats(texts(frame))
            most.append(max(t.count() for t in held))
    assert most[1] <= 4 * most[0]  # before: with the square of the copies
