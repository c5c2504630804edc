"""Each operator against brute force on a small table with nulls, empty and odd texts, repeats and clashing columns."""

from __future__ import annotations

import hashlib
import re
import zlib
from collections import Counter
from itertools import combinations

import numpy as np
import pyarrow as pa
import pytest

from graphsparse.llm import _words as W
from graphsparse.llm import decontaminate, html_text, jaccard, lines, lm, packing, quality, sharding, store, substrings
from graphsparse.llm.components import components, rounds

WORD = re.compile(r"[^\x20\x09-\x0D]+")
LOWER = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def prose(seed: int, n: int) -> str:
    r = np.random.default_rng(seed)
    return " ".join(f"w{r.integers(0, 4000)}" + ("\n" if r.random() < 0.06 else "") for _ in range(n))


def fixture() -> list[tuple[int | None, str | None]]:
    base = [prose(k, 120) for k in range(6)]
    near = base[0].split(" ")
    near[40] = "changed"
    passage = prose(99, 60)
    texts = [*base, base[1], base[1], " ".join(near), None, "", " \n\t ", "one", "a b c d", base[2] + "\n" + passage, passage + " " + base[3], "x y z " * 60, "é　b\x85c " * 30, base[0].upper(), "<|endoftext|> ends  here "]
    return list(enumerate(texts))


@pytest.fixture(scope="module")
def docs(spark):
    rows = [(i, t, "en", "s", len(t or ""), 7, "no") for i, t in fixture()]
    return spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long, n_words long, kept string").repartition(3)


@pytest.fixture(scope="module")
def empty(docs):
    return docs.where("doc_id < 0")


def by_id(df):
    return {r["doc_id"]: r for r in df.collect()}


def test_repetition(docs, empty):
    got = by_id(quality.repetition(docs))
    for i, t in fixture():
        t = t or ""
        w = WORD.findall(t)
        seen, cover = Counter(tuple(w[k : k + 8]) for k in range(len(w) - 7)), set()
        for k in range(len(w) - 7):
            if seen[tuple(w[k : k + 8])] > 1:
                cover |= set(range(k, k + 8))
        real = [x for x in t.split("\n") if WORD.search(x)]
        want = (len(w), sum(map(len, w)), len(re.findall(r"[#*$%&|<>]", t)), len(real) - len(set(real)), len(cover))
        assert want == tuple(got[i][c] for c in ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words"))
        assert got[i]["base_failed"] == (len(w) < 20 or 100 * len(cover) > 30 * len(w))
    assert not got[16]["kept"] and got[0]["kept"]
    assert quality.repetition(empty).count() == 0 and quality.passing(docs).columns == docs.columns


def test_jaccard_components(docs, empty):
    sets = {}
    for i, t in fixture():
        w = WORD.findall((t or "").translate(LOWER))
        sets[i] = {tuple(w[k : k + 5]) for k in range(len(w) - 4)} if len(w) >= 5 else {tuple(w)} if w else set()
    comp = {i: i for i in sets}

    def root(x):
        return x if comp[x] == x else root(comp[x])

    for a in sets:
        for b in sets:
            if a < b and sets[a] and 100 * len(sets[a] & sets[b]) >= 80 * len(sets[a] | sets[b]) and sets[b]:
                x, y = root(a), root(b)
                comp[max(x, y)] = min(x, y)
    got = by_id(jaccard.similar_components(docs))
    assert {i: (r["n_shingles"], r["component_id"]) for i, r in got.items()} == {i: (len(s), root(i)) for i, s in sets.items()}
    assert jaccard.similar_components(empty).count() == 0
    left = jaccard.one_of_each(docs.unionByName(docs.where("doc_id = 3")))
    assert sorted(r[0] for r in left.select("doc_id").collect()) == sorted(i for i in sets if root(i) == i)


def test_jaccard_families(spark, monkeypatch):
    """Near copies of one text, many of them just below the bound, against all pairs, whatever the groups."""
    r = np.random.default_rng(5)
    rows = []
    for family in range(3):
        base = prose(200 + family, 150).split()
        for share in r.uniform(0, 0.06, 25):
            words = list(base)
            for k in r.choice(len(words), int(share * len(words)), replace=False):
                words[k] = f"x{r.integers(0, 6)}" if r.random() < 0.5 else f"own{r.integers(0, 10**6)}"
            rows.append((len(rows), " ".join(words[: int(r.integers(110, 150))])))
    df = spark.createDataFrame(rows, "doc_id long, text string")
    sets = [{tuple(w[k : k + 5]) for k in range(len(w) - 4)} for w in (t.split() for _, t in rows)]
    low = list(range(len(rows)))

    def top(x):
        return x if low[x] == x else top(low[x])

    links = 0
    for a, b in combinations(range(len(rows)), 2):
        if 100 * len(sets[a] & sets[b]) >= 80 * len(sets[a] | sets[b]):
            links += 1
            a, b = sorted((top(a), top(b)))
            low[b] = a
    assert links > 50
    for like in (jaccard.LIKE, 7):  # 7: no leaders at all, so every link comes from the matrix
        monkeypatch.setattr(jaccard, "LIKE", like)
        got = by_id(jaccard.similar_components(df))
        assert all(got[i]["component_id"] == top(i) for i in range(len(rows)))


def test_components_both_ways(spark):
    links = [(1, 2), (2, 3), (7, 3), (10, 11), (11, 10), (5, 5)]
    df = spark.createDataFrame(links, "u long, v long")
    want = {2: 1, 3: 1, 7: 1, 11: 10}
    assert dict(map(tuple, components(df).collect())) == want
    pairs = spark.createDataFrame([(max(a, b), min(a, b)) for a, b in links if a != b], "u long, v long").distinct()
    assert dict(map(tuple, rounds(pairs).collect())) == want


def test_repeated_windows(docs, empty):
    words = {i: WORD.findall(t or "") for i, t in fixture()}
    seen = Counter(tuple(w[k : k + 35]) for w in words.values() for k in range(len(w) - 34))
    got = by_id(substrings.dedupe_substrings(docs))
    for i, w in words.items():
        gone = [False] * len(w)
        for k in range(len(w) - 34):
            if seen[tuple(w[k : k + 35])] > 1:
                gone[k : k + 35] = [True] * 35
        kept = " ".join(x for x, g in zip(w, gone) if not g)
        assert (got[i]["n_words"], got[i]["n_removed"], got[i]["kept_sha256"]) == (len(w), sum(gone), hashlib.sha256(kept.encode()).hexdigest())
    assert substrings.dedupe_substrings(empty).count() == 0


def test_line_alignment(docs, empty):
    assert lines.align([1, 2, 3, 4], [9, 2, 3, 8, 4]) == [(1, 1), (2, 2), (3, 4)]
    assert lines.align([], [1]) == [] and lines.align([1, 1], [1, 1]) == [(0, 0), (1, 1)]
    assert lines.common([1, 2], [2, 1], [20, 20]) in ([0], [1])
    got = by_id(lines.line_report(docs))
    assert got[6]["n_removed"] == got[6]["n_lines"] and got[1]["n_removed"] == 0 and got[9]["n_lines"] == 0
    kept = lines.dedupe_lines(docs)
    assert kept.columns == docs.columns
    left = {r["doc_id"]: r["text"] for r in kept.collect()}
    assert 6 not in left and left[0] == dict(fixture())[0] and left[9] is None
    assert lines.dedupe_lines(empty).count() == 0


def test_lines_that_repeat_are_aligned():
    """A passage that the first text contains twice has no line that is unique in both."""
    a, b = [10, 1, 2, 3, 11, 1, 2, 3, 12], [13, 1, 2, 3, 14]
    assert lines.common(a, b, [6] * 5) == [1, 2, 3] and lines.align(a, b) == [(1, 1), (2, 2), (3, 3)]
    assert lines.common([1, 9, 1, 2, 3, 2, 3], [7, 1, 2, 3, 8, 2], [4] * 6) == [1, 2, 3]
    assert lines.common([10, 1, 11, 1], [13, 1, 14], [6] * 3) == []
    r = np.random.default_rng(3)
    for _ in range(300):
        a, b = (r.integers(0, 4, r.integers(0, 12)).tolist() for _ in range(2))
        n = [(3, 1, 7, 2)[x] for x in b]
        p, q, k, weight = lines.heaviest(a, b, n)
        assert a[p : p + k] == b[q : q + k] and sum(n[q : q + k]) == weight
        assert weight == max((sum(n[y : y + z]) for x in range(len(a)) for y in range(len(b)) for z in range(1, len(b) - y + 1) if a[x : x + z] == b[y : y + z]), default=0)


def test_blocks_of_short_lines_are_found(spark):
    """A copy in lines of four words, and a block whose frequent lines have different first holders."""
    verse = "\n".join(f"v{k} w{k} x{k} y{k}" for k in range(15))
    one, two = "a b c d e f", "g h i j k l"
    texts = [verse, "own line of words\n" + verse, one, two, *(f"text {k}\n{one}\n{two}\nend {k}" for k in range(8))]
    got = by_id(lines.line_report(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")))
    assert [got[k]["n_removed"] for k in range(len(texts))] == [0, 15, 0, 0, 0, *[2] * 7]


def test_runs_of_lines():
    h, n = np.array([1, 2, 3, 1, 2, 3, 2], np.uint64), np.array([4, 4, 4, 4, 4, 4, 10])
    keys, first = lines.runs(h, n, np.array([0, 0, 3, 6, 7]))
    assert first.tolist() == [0, 0, 1, 2, 3] and keys[0] == keys[1] != keys[2]


def test_spaced_seeds(spark, docs, empty):
    item = " ".join(prose(5, 120).split()[10:40])
    changed = item.split()
    changed[12] = "other"
    bench = spark.createDataFrame([(1, item), (2, " ".join(changed)), (3, None), (4, "w1 w2"), (5, "never seen before at all anywhere")], "item_id long, text string")
    got = {r["doc_id"]: sorted(r["items_"]) for r in decontaminate.with_overlaps(docs, bench).collect()}
    assert got[5] == [1, 2] and sum(map(bool, got.values())) == 1
    clean = decontaminate.decontaminate(docs, bench)
    assert clean.columns == docs.columns and clean.count() == len(fixture()) - 1
    assert decontaminate.decontaminate(empty, bench).count() == 0 and decontaminate.decontaminate(docs, bench.where("item_id < 0")).count() == len(fixture())


def test_clashing_columns_pass_through(spark):
    """Names that the operators use themselves, and names with dots."""
    from graphsparse.llm import jaccard as j

    text = prose(1, 60) + "\n" + prose(2, 40)
    rows = [(1, text, 1, "a", "b", "c"), (2, text, 2, "d", "e", "f"), (2, None, 3, "g", "h", "i")]
    df = spark.createDataFrame(rows, "doc_id long, text string, gone long, `a.b` string, items string, id string")
    bench = spark.createDataFrame([(1, prose(2, 40))], "item_id long, text string")
    for out, n in ((lines.dedupe_lines(df), 2), (j.one_of_each(df), 1), (decontaminate.decontaminate(df, bench), 1), (quality.passing(df), None)):
        assert out.columns == df.columns and (n is None or out.count() == n)


def test_every_layout_of_one_substitution_in_five_is_found():
    for n in range(5, 21):
        item = [f"i{k}" for k in range(n)]
        index = decontaminate.Index([7], [" ".join(item)])
        layouts = [x for r in range(n // 5 + 1) for x in combinations(range(n), r)]
        texts = [" ".join(["before", *("other" if k in x else w for k, w in enumerate(item)), "after"]) for x in layouts]
        found = decontaminate.overlaps(pa.array(texts), index)
        assert all(f.get(7, 0) >= min(13, -(-n * 4 // 5)) for f in found), n
    words = [f"i{k}" for k in range(40)]
    fifth = " ".join("other" if k % 5 == 4 else w for k, w in enumerate(words))
    assert decontaminate.overlaps(pa.array([fifth, " ".join(words[:9])]), decontaminate.Index([7], [" ".join(words)])) == [{7: 32}, {}]


def test_agreement():
    r = np.random.default_rng(4)
    for _ in range(300):
        same = r.random(r.integers(0, 40)) < 0.75
        n = len(same)
        want = max((int(same[i:j].sum()) for i in range(n) for j in range(i + 1, n + 1) if same[i:j].sum() >= 4 * (~same[i:j]).sum()), default=0)
        assert decontaminate.agreement(same) == want


def test_store_round_trip(spark, docs, empty, tmp_path):
    from graphsparse import _tokenizer_assets
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    path = str(tmp_path / "ids")
    store.write_store(docs, path)
    store.check_manifest(spark, path)
    ids, sums, start = {r["doc_id"]: r["ids"] for r in store.read_ids(spark, path).collect()}, by_id(store.checksums(spark, path)), 0
    for i, text in fixture():
        want = [*t.encode(text or "", add_special_tokens=False).ids, 2]
        assert ids[i] == want
        assert (sums[i]["start"], sums[i]["n_tokens"], sums[i]["ids_crc32"]) == (start, len(want), zlib.crc32(np.array(want, "<u4").tobytes()))
        start += len(want)
    store.write_store(empty, path + "2")
    assert store.checksums(spark, path + "2").count() == 0


def tokenizer():
    from graphsparse import _tokenizer_assets
    from tokenizers import Tokenizer

    return Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))


def test_long_texts_are_cut(spark):
    """A text longer than a sequence: the first piece is the short one."""
    rows = packing.pack_documents(spark.createDataFrame([(7, prose(3, 3000)), (7, None)], "doc_id long, text string")).collect()
    long = sorted((r["piece"], r["length"]) for r in rows if r["length"] > 1)
    assert len(long) > 3 and long[0][1] <= packing.CAPACITY and {n for _, n in long[1:]} == {packing.CAPACITY}


def test_encoder_with_a_small_cache(monkeypatch):
    """Ids are those of the library however often the caches overflow."""
    from graphsparse.llm import _tokens

    monkeypatch.setattr(_tokens, "CACHE", 40)
    e, t = _tokens.Encoder(), tokenizer()
    texts = [x or "" for _, x in fixture()] + [prose(k, 300) for k in range(5)] + ["a\n\n b.c  d", " x.y", "it's I'll \u00e9t\u00e9.Oui"]
    for _ in range(2):
        assert [x.tolist() for x in e.encode(pa.array(texts))] == [t.encode(x, add_special_tokens=False).ids for x in texts]


def test_packing(docs, empty):
    rows = packing.pack_documents(docs).collect()
    bins: dict[int, list] = {}
    for r in rows:
        bins.setdefault(r["sequence_id"], []).append((r["offset"], r["length"]))
    for b in bins.values():
        at = 0
        for offset, length in sorted(b):
            assert offset == at
            at += length
        assert at <= packing.CAPACITY
    assert packing.pack_documents(empty).count() == 0
    # every piece of every document is there once, with its ids
    t, want = tokenizer(), []
    for i, text in fixture():
        ids = np.array([*t.encode(text or "", add_special_tokens=False).ids, 2], "<u4")
        first = len(ids) % packing.CAPACITY or packing.CAPACITY
        cuts = [0, *range(first, len(ids) + 1, packing.CAPACITY)]
        want += [(i, k, a, b - a, zlib.crc32(ids[a:b].tobytes())) for k, (a, b) in enumerate(zip(cuts[:-1], cuts[1:], strict=True))]
    assert sorted(tuple(r)[:5] for r in rows) == want
    counts = {700: 5, 324: 3, 400: 4, 341: 9, 100: 7, 1024: 2, 1: 5}
    plan = packing.plan(counts)
    seqs = {s + k // each for n, runs in plan.items() for j, (first, s, each, _) in enumerate(runs) for k in range((runs[j + 1][0] if j + 1 < len(runs) else counts[n]) - first)}
    assert -(-sum(n * c for n, c in counts.items()) // 1024) <= len(seqs) <= 14


def test_jump_hash(docs, empty):
    keys = np.arange(20_000, dtype=np.uint64)
    a, b = sharding.jump(W.mix(keys), 16), sharding.jump(W.mix(keys), 17)
    assert set(b[a != b]) == {16} and abs((a != b).mean() - 1 / 17) < 0.01 and np.bincount(a).min() > 1000
    rows = sharding.shard_documents(docs).collect()
    for s in range(16):
        slots = sorted(r["slot"] for r in rows if r["shard"] == s)
        assert slots == list(range(len(slots)))
    assert len(rows) == len(fixture()) and sharding.shard_documents(empty).count() == 0
    got = {r["doc_id"]: r for r in rows}
    for i, text in fixture():
        raw = (text or "").encode()
        assert (got[i]["size"], got[i]["text_crc32"], got[i]["law"]) == (len(raw) + 1, zlib.crc32(raw), "key")
        assert got[i]["grown_shard"] in (got[i]["shard"], 16)


def test_lm_counts(spark, docs, empty):
    model = lm.train(docs)
    words = [w for _, t in fixture() for w in WORD.findall((t or "").translate(LOWER))]
    assert model.words == len(words) and len(model.tables[0][0]) == sum(c > 1 for c in Counter(words).values())
    got = by_id(lm.score(docs, model))
    assert got[9]["mean_log_score"] is None and got[1]["mean_log_score"] > got[4]["mean_log_score"]
    assert lm.score(empty, model).count() == 0


def backoff(texts):
    """Words, unknown words and mean log score of each text by the definition, from counts of all n-grams."""
    docs = [WORD.findall((t or "").translate(LOWER)) for t in texts]
    c = Counter(tuple(w[k : k + n]) for w in docs for n in (1, 2, 3) for k in range(len(w) - n + 1))
    c = {g: n for g, n in c.items() if n > 1}
    total = sum(map(len, docs))
    unknown = max(1, total - sum(n for g, n in c.items() if len(g) == 1))

    def at(w, k):
        steps = 0
        for n in (min(k, 2), min(k, 1)):
            if n and (g := tuple(w[k - n : k + 1])) in c and n + steps == min(k, 2):
                return np.log(c[g] / c[g[:-1]]) + steps * np.log(0.4)
            steps = min(k, 2) - n + 1 if n else steps
        return np.log(c.get((w[k],), unknown) / total) + min(k, 2) * np.log(0.4)

    return [(len(w), sum((x,) not in c for x in w), float(np.mean([at(w, k) for k in range(len(w))])) if w else None) for w in docs]


def test_lm_chunks_depend_on_the_rows_alone(monkeypatch):
    monkeypatch.setattr(lm, "CHUNK_BYTES", 500)
    t = pa.RecordBatch.from_arrays([pa.array(range(200)), pa.array([None if k % 17 == 0 else "ab c" * (k % 60) for k in range(200)])], ["i", "t"])
    names = {n: [x.column("chunk")[0].as_py() for x in lm._chunked(t.slice(k, n) for k in range(0, 200, n))] for n in (200, 1, 7, 64)}
    assert len(names[200]) > 5 and all(x == names[200] for x in names.values())


def test_lm_packed_numbers():
    r = np.random.default_rng(0)
    for ranges in (1, 7):
        keys = np.unique(r.integers(0, 1 << 63, 1000, dtype=np.uint64) * np.uint64(2))
        at = lm._bounds(keys, ranges)
        parts = [(k, keys[at[k] : at[k + 1]]) for k in range(ranges)]
        assert all((lm._unpack_keys(lm._pack_keys(x, k, ranges), len(x), k, ranges) == x).all() for k, x in parts)
    for x in ([], [0], [1, 0, 300, 1 << 40]):
        assert lm._unpack(lm._pack(np.array(x, np.int64)), len(x)).tolist() == x


def test_lm_scores(spark, docs, monkeypatch):
    monkeypatch.setattr(lm, "RANGE_BYTES", 2_000)
    want = dict(zip([i for i, _ in fixture()], backoff([t for _, t in fixture()]), strict=True))
    for df in (lm.score_own(docs), lm.score(docs, lm.train(docs))):
        got = by_id(df)
        assert len(got) == len(want)
        for i, (n, new, mean) in want.items():
            assert (got[i]["n_words"], got[i]["n_unknown"]) == (n, new)
            assert got[i]["mean_log_score"] == (None if mean is None else pytest.approx(mean, abs=2e-6))


def test_lm_keeps_rare_ngrams_of_a_large_corpus(spark):
    """What occurs twice is in the model however many words there are."""
    texts = ["a " * 2_500_000, "x y z", "x y z", "only"]
    got = by_id(lm.score_own(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")))
    assert got[1]["n_unknown"] == 0 and got[3]["n_unknown"] == 1
    assert got[1]["mean_log_score"] == pytest.approx(np.log(2 / 2_500_007) / 3, abs=2e-6)


def test_html(spark):
    page = "<html><body><nav>menu</nav><article><h1>T &amp; x</h1><p>a <b>b</b><br>c<p>d&nbsp;e<div class='share'>go</div><section class='comments'><p>hi</p></section></article><footer>f</footer>"
    same = "<body><div><div>site line of every page</div><p>own {}</p></div>"
    rows = [(0, "http://h/1", page), (1, "http://h/2", None), *((k, "http://t/x", same.format(f"text number {k} that is only here")) for k in range(2, 8))]
    got = {r["page_id"]: r["text"] for r in html_text.extract(spark.createDataFrame(rows, "page_id long, url string, html string")).collect()}
    assert got[0] == "T & x a b c d e" and got[1] == ""
    assert all(got[k] == f"own text number {k} that is only here" for k in range(2, 8))


def test_html_vague_names(spark):
    """A name that only hints at no content doesn't take most of a page; a small element of that name goes."""
    page = "<body><div class='related-work'><p>the text of the page itself is in here</p></div><div class='share'>go</div></body>"
    rows = [(1, "http://h/1", page), (1, None, page), (2, "http://h/2", "")]
    got = [tuple(r) for r in html_text.extract(spark.createDataFrame(rows, "page_id long, url string, html string")).select("page_id", "text", "n_chars").collect()]
    want = "the text of the page itself is in here"
    assert sorted(got) == [(1, want, len(want))] * 2 + [(2, "", 0)]
    assert html_text.extract(spark.createDataFrame([], "page_id long, url string, html string")).count() == 0


def test_html_counts_templates(spark):
    """Subtrees on three pages of a host and a tenth of them are templates, as a brute-force count says."""
    line = lambda k: f"<ul><li><a href='/m'>menu</a></li><li><a href='/{k}'>own {k}</a></li></ul>"
    rows = [(k, f"http://h/{k}", f"<body>{line(k)}<p>text of page {k} that nobody else has</p></body>") for k in range(6)]
    got = html_text.extract(spark.createDataFrame(rows, "page_id long, url string, html string")).collect()
    assert all(r["n_template"] == 1 and r["n_deleted"] == 1 and r["text"] == f"own {r['page_id']} text of page {r['page_id']} that nobody else has" for r in got)


def test_long_text_and_nulls():
    text = "a b " * 1_500_000
    m = quality.measure(pa.array([text, None, "x"]))
    assert m["n_words"].tolist() == [3_000_000, 0, 1]


def test_store_encodes_a_batch_of_five_megabytes_at_once():
    import pyarrow as pa

    from graphsparse.llm import _words as W
    from graphsparse.llm import store

    batch = pa.RecordBatch.from_arrays([pa.array(range(2_000)), pa.array(["x" * 2_500] * 2_000)], ["i", "t"])
    assert len(list(W.slices(batch, "t", store.TOKEN_SLICE))) == 1 and store.BATCH_ROWS == 2_000


def test_store_makes_rows_of_one_kind_at_a_time_and_keeps_the_first_of_each_chunk(spark, tmp_path):
    import numpy as np
    import pyarrow as pa

    rng = np.random.default_rng(4)
    texts = [" ".join(f"w{x}" for x in rng.integers(0, 500, 900)) for _ in range(6)]
    docs = spark.createDataFrame([(k, texts[k % 6] if k != 9 else None) for k in range(18)], "doc_id long, text string")
    got = store._objects(docs, "doc_id", "text", None, 2, 4)
    one = store._rows("chunk", [1, 2], hash=[b"a", b"b"], n=[3, 4], payload=[b"x", b"y"])
    assert one.schema.names == [c.split()[0] for c in store.OBJECTS.split(", ")] and one.column("lengths").null_count == one.column("doc_id").null_count == 2
    rows = got.collect()
    assert sorted(r["doc_id"] for r in rows if r["kind"] == "recipe") == list(range(18))
    assert all(sum(r["lengths"]) == r["n_tokens"] and len(r["lengths"]) == len(r["hashes"]) for r in rows if r["kind"] == "recipe")
    h = [None, None, b"a", b"a", b"b", b"c", b"c", b"d"]
    for cut in range(len(h) + 1):
        batches = [pa.RecordBatch.from_arrays([pa.array(x, pa.binary())], ["hash"]) for x in (h[:cut], h[cut:])]
        assert [v for b in store._once(iter(batches)) for v in b.column("hash").to_pylist()] == [None, None, b"a", b"b", b"c", b"d"]


def test_the_store_s_encoder_keeps_what_it_knows():
    """More pieces than the default cache holds are encoded once, and the ids are the same as with a small cache."""
    from graphsparse.llm import _tokens, store

    texts = pa.array([" ".join(f"w{(k * 7919 + j) % 90_000:x}q" for j in range(900)) for k in range(100)])
    large, small = _tokens.Encoder(most=store.KNOWN), _tokens.Encoder(most=2_000)
    first, calls = large.encode(texts), []
    large.cache.learn = lambda new: calls.append(len(new))
    assert all((a == b).all() and (a == c).all() for a, b, c in zip(first, large.encode(texts), small.encode(texts), strict=True))
    assert not calls and len(small.cache.known) <= 90_000 and store.KNOWN > _tokens.CACHE
