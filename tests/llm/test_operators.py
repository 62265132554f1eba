"""Corpus operators against brute force on small tables, and their defined edge cases."""

import collections
import hashlib
import re
import zlib

import numpy as np
from sessionsim import _tokenizer_assets
import pytest
from pyspark.sql import functions as F

from sessionsim.llm import bpe, cotrain, counts, exact, forest, html, lines, near, packing, pieces, suffixes
from sessionsim.llm import queries as registered

SCHEMA = "doc_id bigint, text string, lang string, source string, n_chars bigint, h string, keep_id int, body string, digest string, removed int, part string, signature int, start int"
BYTE, WORD = _tokenizer_assets.path("byte_bpe_50k.json"), _tokenizer_assets.path("word_bpe_49k.json")
LONG = " ".join(f"word{i % 977} thing{i % 13}" for i in range(30_000))
PASSAGE = "one very particular passage of quite a few words that several of these documents happen to share verbatim"
AWKWARD = [
    (1, "Alpha beta gamma delta epsilon zeta eta.\nA second line of six words here.\nx"),
    (2, "Alpha beta gamma delta epsilon zeta eta.\nA second line of six words here.\nx"),
    (2, "Alpha beta gamma delta epsilon zeta eta.\nA second line of six words here.\nx"),
    (3, None), (4, ""), (None, "a text without an id, which is longer than fifty bytes in any case"), (None, None),
    (5, LONG), (6, f"it's {PASSAGE} don't 'll  \t\n x"), (7, f"{PASSAGE} <|endoftext|> ünïcödé 日本語 ١٢ ² \x1c \x85 end"), (8, "   "), (9, "aaaa" * 500), (10, "a\x00b"), (11, "ΑΣ Σ İ ǅ"),
]


@pytest.fixture(scope="module")
def awkward(spark):
    rows = [(i, t, None, None, None, "x", 1, None, "d", 2, "p", 3, 4) for i, t in AWKWARD]
    return spark.createDataFrame(rows, SCHEMA)


@pytest.fixture(scope="module")
def empty(spark):
    return spark.createDataFrame([], SCHEMA)


@pytest.fixture(scope="module")
def docs(spark, small):
    return spark.read.parquet(f"{small}/documents.parquet")


def texts(df):
    return [(r.doc_id, r.text or "") for r in df.select("doc_id", "text").collect()]


# -- tokens ------------------------------------------------------------------------------------------------------------------------


@pytest.fixture(scope="module")
def library():
    from tokenizers import Tokenizer

    return Tokenizer.from_file(BYTE), Tokenizer.from_file(WORD)


def awkward_strings(n=400):
    rng = np.random.default_rng(1)
    alphabet = list("abstmdrvle'  \n\t12.,é<|") + ["<|endoftext|>", "日", "́"]
    return ["".join(rng.choice(alphabet, size=rng.integers(1, 40))) for _ in range(n)] + [t or "" for _, t in AWKWARD]


def test_encoder_counter_and_words_equal_the_library(library):
    strings = awkward_strings()
    want = [e.ids for e in library[0].encode_batch(strings, add_special_tokens=False)]
    coder = bpe.encoder_for(BYTE)
    got = [np.frombuffer(coder.encode(t), dtype="<u4").tolist() for t in strings]
    assert got == want
    assert [coder.vocabulary.decode(np.array(i, dtype=np.int64)).decode() for i in got] == strings
    counter = counts.Counter(BYTE, limit=50)
    counter.transducer.limit = 40  # states are emptied and found anew
    assert counter.counts(strings) == [len(i) for i in want]
    words = packing.WordEndTokens(WORD, limit=100)
    assert [np.frombuffer(x, dtype="<u4").tolist() for x in words.encode_all(strings)] == [e.ids for e in library[1].encode_batch(strings, add_special_tokens=False)]


def test_pair_table_equals_merging():
    vocabulary = bpe.encoder_for(BYTE).vocabulary
    rng = np.random.default_rng(2)
    ids = list(vocabulary.id_of.values())
    for a, b in zip(rng.choice(ids, 3000), rng.choice(ids, 3000), strict=True):
        assert vocabulary._edges(int(a), int(b)) == (vocabulary.merged(vocabulary.tokens[a] + vocabulary.tokens[b]) == [a, b])


def any_strings(n=400):
    """Strings in which any class of characters of any script may stand next to any other."""
    rng = np.random.default_rng(4)
    alphabet = [*"abstmdrvle'  \n\t12.", *"éΣИ日語كक가", *"٣²Ⅷ½〇", *"\u0301\u093f\u200d\ufe0f", *"\x00\x1c\x85\xa0\u2028\u3000\u200b", *"😀𝒳𝟙𠀀€—’"]
    return ["".join(rng.choice(alphabet, size=rng.integers(1, 60))) for _ in range(n)]


def test_pieces_by_state_maps_equal_the_pattern():
    for text in awkward_strings() + any_strings() + ["日本語 ' s " * 500]:
        if text:
            starts = counts.piece_starts(text)
            assert [text[a:b] for a, b in zip(starts, [*starts[1:], len(text)], strict=True)] == pieces.split_bytes_level(text)


def test_counts_of_any_characters_equal_the_library(library):
    every = [f"a{chr(c)}1{chr(c)} {chr(c)} b'{chr(c)}" for c in range(0, 0x30000, 17) if not 0xD800 <= c < 0xE000]
    strings = any_strings() + every
    want = [len(e.ids) for e in library[0].encode_batch(strings, add_special_tokens=False)]
    counter = counts.Counter(BYTE)
    assert counter.counts(strings) == want
    assert counter.counts(strings, block=100) == want


def test_round_trip_and_counts_over_a_table(awkward, empty, library):
    want = {}
    for i, t in AWKWARD:
        ids = library[0].encode(t or "", add_special_tokens=False).ids
        want[i, t] = (len(ids), hashlib.sha256(np.array(ids, dtype="<u4").tobytes()).hexdigest(), hashlib.sha256((t or "").encode()).hexdigest())
    got = bpe.round_trip_digests(awkward, BYTE).collect()
    assert sorted((r.n_tokens, r.ids_sha256, r.decoded_sha256) for r in got) == sorted(want[i, t] for i, t in AWKWARD)
    numbers = counts.count_tokens(awkward, BYTE, limit=10).collect()
    assert sorted((r.n_tokens, r.over_limit) for r in numbers) == sorted((want[i, t][0], want[i, t][0] > 10) for i, t in AWKWARD)
    back = bpe.decode(bpe.encode(awkward, BYTE), BYTE).collect()
    assert sorted(r.text for r in back) == sorted(t or "" for _, t in AWKWARD)
    assert bpe.round_trip_digests(empty, BYTE).count() == counts.count_tokens(empty, BYTE).count() == 0


def test_packing(awkward, empty, docs, library):
    for df in (awkward, docs):
        rows = packing.pack(df.repartition(3), WORD, window=256, end_id=1).collect()
        by_doc = collections.defaultdict(list)
        by_sequence = collections.defaultdict(list)
        for r in rows:
            by_doc[r.doc_id, r.doc_tokens].append(r)
            by_sequence[r.sequence_id].append(r)
        for held in by_sequence.values():
            held.sort(key=lambda r: r.offset)
            assert [r.offset for r in held] == [sum(x.length for x in held[:i]) for i in range(len(held))] and sum(r.length for r in held) <= 256
        padding = sum(256 - n for held in by_sequence.values() if (n := sum(r.length for r in held)) & (n - 1))
        assert padding == 0
        wanted = collections.defaultdict(list)
        for i, t in texts(df):
            ids = library[1].encode(t, add_special_tokens=False).ids + [1]
            wanted[i, len(ids)].append(ids)
        assert set(by_doc) == set(wanted)
        for key, held in by_doc.items():
            if len(wanted[key]) == 1:
                held.sort(key=lambda r: r.start)
                at = 0
                for r in held:
                    assert r.start == at and zlib.crc32(np.array(wanted[key][0][at : at + r.length], dtype="<u4").tobytes()) == r.ids_crc32
                    at += r.length
                assert at == key[1]
            else:
                assert sum(r.length for r in held) == sum(map(len, wanted[key]))
    assert packing.pack(empty, WORD).count() == 0


def test_sum_of_squares_takes_the_least_sum():
    state = packing.SumOfSquares(10, 0)
    rng = np.random.default_rng(3)
    for i in range(300):
        size = int(rng.integers(1, 10))
        before = state.count.copy()
        costs = {}
        for level in range(0, 10):
            if level == 0 or before[level]:
                if level + size <= 10:
                    after = before.copy()
                    after[level] -= level > 0
                    if level + size < 10:
                        after[level + size] += 1
                    costs[level] = int((after**2).sum())
        state.place((i, 0, b"\0" * 4 * size, size))
        assert int((state.count**2).sum()) == min(costs.values())


# -- duplicates --------------------------------------------------------------------------------------------------------------------


@pytest.mark.parametrize("keep", ["smallest", "largest"])
@pytest.mark.parametrize("weak", [False, True])
def test_exact_dedup(awkward, empty, keep, weak):
    options = {"hash_of": lambda c: F.substring(F.md5(c), 1, 1)} if weak else {}  # with one hex digit nearly every group is a collision
    got = exact.exact_dedup(awkward, keep=keep, **options).collect()
    groups = collections.defaultdict(list)
    for i, t in AWKWARD:
        groups[t or ""].append(i)
    best = {t: (min if keep == "smallest" else max)([i for i in ids if i is not None], default=None) for t, ids in groups.items()}
    want = [(i, best[t or ""], len(groups[t or ""]), i == best[t or ""], hashlib.sha256((t or "").encode()).hexdigest()) for i, t in AWKWARD]
    order = lambda r: tuple(str(x) for x in r)
    assert sorted(map(tuple, got), key=order) == sorted(want, key=order)
    assert exact.exact_dedup(empty).count() == 0
    kept = exact.keep_first(awkward, **options)
    assert kept.columns == awkward.columns and kept.count() == len(groups)


def test_keep_first_carries_columns_of_any_name(spark):
    df = spark.createDataFrame([(2, "a", "x", 1), (1, "a", "y", 2), (3, None, "z", 3), (4, "", "w", 4), (None, "a", "v", 5)], "doc_id bigint, text string, `content hash` string, `a.b` int").withColumn("h", F.lit(7)).withColumn("rank", F.lit(8)).withColumn("row", F.lit(9))
    got = exact.keep_first(df)
    assert got.columns == df.columns
    assert sorted(map(tuple, got.collect())) == [(1, "a", "y", 2, 7, 8, 9), (3, "", "z", 3, 7, 8, 9)]


def naive_repeats(rows, run_words=25, length=50):
    """str(id), text, removed spans of every row, from the definition: words in repeated runs of lines and in repeated windows go with the white space after them."""
    word = re.compile(r"([^\x20\x09-\x0D]+)[\x20\x09-\x0D]*")
    lines, windows = {}, {}
    cut_up = []
    for i, t in rows:
        found = list(word.finditer(t))
        words = [m[1].lower() for m in found]
        per_line = [list(g) for g in ([n for n, m in enumerate(found) if t.count("\n", 0, m.start()) == k] for k in range(t.count("\n") + 1)) if g] if len(t) < 20_000 or "\n" in t else [list(range(len(found)))]
        cut_up.append((i, t, found, words, per_line))
        if i is not None:
            for g in per_line:
                key = tuple(words[n] for n in g)
                lines[key] = min(lines.get(key, i), i)
            for n in range(len(words) - length + 1):
                key = tuple(words[n : n + length])
                windows[key] = min(windows.get(key, i), i)
    out = []
    for i, t, found, words, per_line in cut_up:
        gone, run, seen = set(), [], set()
        for g in [*per_line, None] if i is not None else []:
            key = tuple(words[n] for n in g) if g else None
            if g and (lines[key] < i or key in seen):
                run += g
            else:
                gone |= set(run) if len(run) >= run_words else set()
                run = []
            seen.add(key)
        for n in range(len(words) - length + 1) if i is not None else []:
            if windows[tuple(words[n : n + length])] < i:
                gone |= set(range(n, n + length))
        spans = []
        for n in sorted(gone):
            if spans and spans[-1][1] == found[n].start():
                spans[-1][1] = found[n].end()
            else:
                spans.append([found[n].start(), found[n].end()])
        kept, at = "", 0
        for x, y in spans:
            kept, at = kept + t[at:x], y
        out.append((str(i), kept + t[at:], [tuple(s) for s in spans]))
    return sorted(out)


def naive_spans(rows, length=50):
    first = {}
    for i, t in rows:
        data = t.encode()
        if i is not None:
            for a in range(len(data) - length + 1):
                w = data[a : a + length]
                first[w] = min(first.get(w, i), i)
    out = []
    for i, t in rows:
        data = t.encode()
        gone = np.zeros(len(data), dtype=bool)
        if i is not None:
            for a in range(len(data) - length + 1):
                if first[data[a : a + length]] < i:
                    gone[a : a + length] = True
        spans = int((np.diff(np.concatenate([[0], gone.astype(int)])) == 1).sum())
        out.append((str(i), len(data), spans, hashlib.sha256(bytes(b for b, g in zip(data, gone, strict=True) if not g)).hexdigest()))
    return sorted(out)


def test_suffix_dedup(spark, awkward, empty, docs):
    # a passage in more documents than have a shard in common, whole copies, and long runs of one letter
    many = spark.createDataFrame([(i, f"start {i} of it {PASSAGE} and end {i % 7}" if i % 3 else "c" * (60 + i % 5)) for i in range(400)], "doc_id bigint, text string")
    for df in (awkward, docs.limit(120), many.repartition(2), many.repartition(20)):
        got = suffixes.removed_spans(df, length=50, bucket_chars=4000, shard_chars=2000).collect()
        assert sorted((str(r.doc_id), r.n_bytes, len(r.removed), hashlib.sha256(r.kept).hexdigest()) for r in got) == naive_spans(texts(df))
    assert suffixes.removed_spans(empty).count() == 0


def test_suffix_order_and_prefixes():
    rng = np.random.default_rng(5)
    for size in (1, 30, 500):
        text = rng.choice(np.frombuffer(b"ab", dtype=np.uint8), size=size)
        order, words = suffixes.suffix_order(text, 64)
        data = text.tobytes()
        assert [data[i : i + 64] for i in order] == sorted(data[i : i + 64] for i in range(size))
        left = size - np.arange(size)
        common = lambda a, b: next((n for n, (x, y) in enumerate(zip(data[a:], data[b:], strict=False)) if x != y), min(size - a, size - b))
        assert suffixes.common_prefixes(order, words, left).tolist() == [common(a, b) for a, b in zip(order[:-1].tolist(), order[1:].tolist(), strict=True)]


def naive_components(rows):
    sets = collections.defaultdict(set)
    for i, t in rows:
        words = [w for w in re.split("[\x20\x09-\x0d]+", "".join(c.lower() if "A" <= c <= "Z" else c for c in t)) if w]
        sets[i] |= {tuple(words[k : k + 5]) for k in range(len(words) - 4)} if len(words) >= 5 else {tuple(words)} if words else set()
    ids = sorted(sets)
    root = {i: i for i in ids}

    def top(i):
        while root[i] != i:
            i = root[i]
        return i

    for a in ids:
        for b in ids:
            if a < b and sets[a] and sets[b] and 100 * len(sets[a] & sets[b]) >= 75 * len(sets[a] | sets[b]):
                x, y = sorted((top(a), top(b)))
                root[y] = x
    return {i: (len(sets[i]), top(i)) for i in ids}


def test_near_duplicates(spark, awkward, empty, docs):
    rng = np.random.default_rng(6)
    base, other = [f"w{i}" for i in range(60)], [f"w{i}" for i in range(22)] + [f"v{i}" for i in range(38)]
    rows = []
    for i in range(150):  # two large groups of near copies that also share a part
        words = list(base if i % 2 else other)
        for _ in range(int(rng.integers(0, 2))):
            words[int(rng.integers(60))] = f"x{rng.integers(9)}"
        rows.append((i, " ".join(words)))
    hot = spark.createDataFrame(rows, "doc_id bigint, text string")
    for df in (hot, docs, awkward.where("doc_id IS NOT NULL")):
        want = naive_components(texts(df))
        got = near.near_duplicates(df, block=16, small=4).collect()
        assert len(got) == df.count()
        for r in got:
            assert (r.n_shingles, r.component_id, r.kept) == (*want[r.doc_id], r.doc_id == want[r.doc_id][1])
    nameless = [r for r in near.near_duplicates(awkward).collect() if r.doc_id is None]
    assert len(nameless) == 2 and all(r.kept and r.component_id is None for r in nameless)
    assert near.near_duplicates(empty).count() == 0


def test_a_large_node_without_a_main_component(spark):
    """Hundreds of texts share most of their words but are no near duplicates, but for some pairs and a few chains: all blocks meet, none is unbounded."""
    rng = np.random.default_rng(12)
    shared = [f"s{i}" for i in range(70)]
    rows = []
    for i in range(260):
        own = [f"t{i}x{j}" for j in range(25)]
        rows.append((2 * i, " ".join(shared + own)))
        if i % 9 == 0:
            rows.append((2 * i + 1, " ".join(shared + own[:-1] + [f"u{i}"])))
    rows += [(1000 + i, " ".join(shared + [f"c{j}" for j in range(i, i + 30)])) for i in range(0, 40, 2)]  # chains of near copies
    order = rng.permutation(len(rows))
    df = spark.createDataFrame([rows[i] for i in order], "doc_id bigint, text string")
    want = naive_components(rows)
    for options in ({"small": 4, "block": 16, "side": 20}, {"small": 4, "block": 1000, "side": 1000}, {}):
        got = {r.doc_id: (r.n_shingles, r.component_id) for r in near.near_duplicates(df, **options).collect()}
        assert got == want


def test_matrix_intersections_are_exact():
    rng = np.random.default_rng(7)
    sets = [np.unique(rng.integers(0, 60, size=n).astype(np.uint64)) for n in rng.integers(1, 50, size=20)]
    got = near.common_counts(sets, np.arange(20), np.arange(20), width=7)
    assert (got == [[np.intersect1d(a, b).size for b in sets] for a in sets]).all()


# -- neighbours, quality, pages ----------------------------------------------------------------------------------------------------


def test_nearest(spark, small, empty):
    df = spark.read.parquet(f"{small}/embeddings.parquet")
    bad = spark.createDataFrame([(10_000, None), (10_050, [0.0] * 64), (10_100, [float("nan")] * 64), (10_150, [None] * 64), (10_200, [1.0]), (None, [1.0] * 64)], "vec_id bigint, embedding array<float>")
    both = df.select("vec_id", "embedding").unionByName(bad).withColumn("score", F.lit(1)).withColumn("v", F.lit(2))
    got = forest.nearest(both, F.col("vec_id") % 50 == 0, k=5)
    want = forest.nearest_exact(df, F.col("vec_id") % 50 == 0, k=5).collect()
    exact_scores = {(r.query_id, r.vec_id): r.score for r in want}
    rows = got.collect()
    assert {r.query_id for r in rows} == {r.query_id for r in want}
    assert len(set(exact_scores) & {(r.query_id, r.vec_id) for r in rows}) >= 0.9 * len(want)
    assert all(abs(exact_scores.get((r.query_id, r.vec_id), r.score) - r.score) < 1e-12 for r in rows)
    few = spark.createDataFrame([(0, [1.0, 0.0]), (1, [1.0, 0.0]), (2, [1.0, 0.0]), (2, [1.0, 0.0])], "vec_id bigint, embedding array<float>")
    assert [(r.vec_id, r["rank"]) for r in forest.nearest(few, F.col("vec_id") == 0).orderBy("rank").collect()] == [(1, 1), (2, 2)]
    assert forest.nearest(few.limit(0), F.col("vec_id") == 0).count() == 0


def test_quality_on_held_out_labels(spark, small):
    docs = spark.read.parquet(f"{small.replace('0.001', '0.1')}/documents.parquet")
    labels = spark.read.parquet(f"{small.replace('0.001', '0.1')}/labels.parquet")
    seen = F.pmod(F.xxhash64("doc_id", F.lit(99)), F.lit(2)) == 0
    scored = cotrain.score(docs, cotrain.fit(docs, labels.where(seen), labelled=1200, unlabelled=600)).join(labels.where(~seen), "doc_id")
    right, n, lost = scored.agg(F.avg((F.col("kept") == (F.col("quality") == 1)).cast("int")), F.count(F.lit(1)), F.sum((~F.col("kept") & (F.col("quality") == 1)).cast("int"))).first()
    assert n > 1500 and right > 0.99 and lost <= 0.002 * n


def test_quality_scores_equal_their_definition(spark, small, docs):
    """Every score of the table from whole texts, word by word, without the scorer's memory and its hashed rows."""
    model = cotrain.fit(docs, spark.read.parquet(f"{small}/labels.parquet"))
    sure = lambda x: 1 / (1 + np.exp(-x))
    a1, b1, a2, b2, c1, c2, c0 = model.scale
    got = {r.doc_id: r for r in cotrain.score(docs, model).collect()}
    rows = docs.select("doc_id", "text", "lang", "source", "n_chars").collect()
    assert len(got) == len(rows) == len({r.doc_id for r in rows})
    for r in rows:
        text = r.text or ""
        words = text.split()
        n = max(len(words), 1)
        content = model.content[cotrain.ONE]
        for w in words:
            for name in (w.lower(), "\x00" + cotrain.shape(w)):
                content += model.content[zlib.crc32(name.encode("utf-8", "replace")) % cotrain.WIDTH] / n
        content += model.content[cotrain.REPEATS] * sum(a == b for a, b in zip(words, words[1:])) / n
        content += model.content[cotrain.DISTINCT] * len(set(words)) / n
        names = [f"lang\x00{r.lang}", f"source\x00{r.source}"]
        for k, x in enumerate(cotrain.metadata_numbers(text, r.n_chars)):
            names.append(f"{k}\x00{sum(edge < x for edge in model.bins[k])}")
        metadata = sum(model.metadata[zlib.crc32(name.encode()) % cotrain.META] for name in names)
        odds = a1 * content + b1, a2 * metadata + b2
        want = sure(odds[0]), sure(odds[1]), sure(c1 * odds[0] + c2 * odds[1] + c0)
        one = got[r.doc_id]
        assert np.allclose((one.p_content, one.p_metadata, one.p_quality), want, rtol=1e-9, atol=1e-12)
        assert one.kept == (one.p_quality >= model.threshold)


def test_quality_edge_cases(spark, awkward, empty, small):
    labels = spark.read.parquet(f"{small}/labels.parquet")
    docs = spark.read.parquet(f"{small}/documents.parquet")
    model = cotrain.fit(docs, labels)
    assert cotrain.score(awkward, model).count() == len(AWKWARD)
    assert cotrain.score(empty, model).count() == 0
    none = cotrain.fit(docs, labels.limit(0))
    assert cotrain.score(awkward, none).where("kept").count() == len(AWKWARD)
    assert cotrain.keep_good(docs, none).count() == docs.count() and cotrain.keep_good(docs, model).columns == docs.columns


PAGE = """<html><head><title>T</title><style>p{}</style><script>var x="<p>no</p>";</script></head><body><nav><ul><li><a href="/">Home</a><li><a href="/b">B</a></ul></nav><div class="ad">Buy now.</div>
<article><h1>The  title &amp; more</h1><p>First paragraph, with <b>bold</b>&nbsp;text<br>and a break.<p>Second one is open<!-- <p>hidden</p> --><ul><li>item one</li><li>item two</li></ul></article><footer><p>Imprint</p></footer></body>"""


def test_main_text(spark, small):
    pages = spark.read.parquet(f"{small}/pages.parquet")
    model = html.fit(pages)
    odd = spark.createDataFrame([(1, "u", PAGE, 1), (2, None, None, 1), (3, "u", "", 1), (4, "u", "<<p <p>>&amp;<", 1), (None, "u", PAGE, 1), (1, "u", PAGE, 1)], "page_id bigint, url string, html string, text int")
    got = html.main_text(odd, model).collect()
    want = "The title & more\n\nFirst paragraph, with bold text and a break.\n\nSecond one is open\n\nitem one\n\nitem two"
    assert [r.text for r in got if r.text.startswith("The")] == [want] * 3 and all(r.n_chars == len(r.text) for r in got)
    assert html.main_text(odd.limit(0), model).count() == 0 and len(got) == 6
    assert html.fit(odd.limit(0)) is None and html.main_text(odd, None).count() == 6


def test_pages_of_other_builds():
    """Held-out pages, rewritten with other wrappings and boilerplate: nearly every node gets its label."""
    import duckdb

    rows = [r[0] for r in duckdb.sql("SELECT html FROM '/root/testdata/sf0.01/pages.parquet' ORDER BY page_id").fetchall()]
    x, y = html.training_rows(rows[:120])
    u, v = html.training_rows(rows[120:], seed=77)
    assert ((html.Boosted().fit(x, y).score(u) > 0) == v).mean() > 0.99


# -- registered queries ------------------------------------------------------------------------------------------------------------


@pytest.mark.parametrize("name", sorted(registered.SQL))
def test_equals_sql(spark, small, name):
    from oracle import same

    same(spark, small, registered.QUERIES[name], registered.SQL[name])


@pytest.mark.parametrize("name", sorted(set(registered.QUERIES) - set(registered.SQL)))
def test_runs(spark, small, name):
    assert registered.QUERIES[name](spark, small).count() > 0
