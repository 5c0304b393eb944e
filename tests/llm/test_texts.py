"""Page texts, quality, chats, shards, mixtures, packed and encoded ids, and the pipeline."""

import random
import zlib
from collections import defaultdict

import numpy as np
import pyarrow as pa
import pytest

from sparsefront.llm import chat, common, html_text, huffman, mixing, packing, quality, sharding, tokens

SF = "/root/testdata/sf0.001"
DOC = "doc_id long, text string, lang string, source string, n_chars long, _m_key string"
ODD = [None, "", "  ", "a", "a", "word " * 20000, "x.\n\ny  z", "<|endoftext|> \x1c q r", "Grüße! ΑΣ Σ. é"]


def odd_docs(spark):
    rows = [(i, t, [None, "en", "de"][i % 3], [None, "s1", "s2", "s3"][i % 4], 1, "z") for i, t in enumerate(ODD)]
    return spark.createDataFrame([*rows, rows[3], (None, "no id", "en", "s1", 1, "z")], DOC)


def plain(name, text):
    """The library's own ids, by a tokenizer that nothing else has touched."""
    from sparsefront import _tokenizer_assets
    from tokenizers import Tokenizer

    if name not in _fresh:
        _fresh[name] = Tokenizer.from_file(_tokenizer_assets.path(name))
    return _fresh[name].encode(text or "", add_special_tokens=False).ids


_fresh = {}


# pages
def test_pages_written_by_rule():
    model = html_text.model()
    bad = 0
    for source, good in html_text.labelled_pages(60, 5):
        page = html_text.Page(source)
        bad += html_text.extract([source], model)[0] != "\n\n".join(page.text[i] for i in page.leaf if page.text[i] in good)
    assert bad <= 2


def test_pages_lose_no_element_but_raw_ones():
    long = "This is a sentence of the article, long enough, with commas, to be taken for text by the model. " * 4

    def text(source):
        return "\n".join(html_text.Page(source).text)

    for tag in ("noscript", "svg", "math", "iframe", "object"):
        assert "inner words" in text(f"<body><p>{long}<{tag}>inner words</{tag}></p><p>{long} the end</p></body>")
        assert "the end" in text(f"<body><p>{long}</p><{tag}><p>{long} the end</p></body>")
        nested = text(f"<body><{tag}>one<{tag}>two</{tag}>three</{tag}><p>the end</p></body>")
        assert all(w in nested for w in ("one", "two", "three", "the end"))
    kept = html_text.extract([f"<article><p>{long}</p><noscript><p>{long} hidden words</p></noscript><p>{long}</p></article>"], html_text.model())[0]
    assert "hidden words" in kept
    assert text("<body><template>in<template>ner</template>most</template><p>rest</p>").split() == ["rest"]
    assert text("<body><template><p>rest</p>").split() == ["rest"]
    assert text("<body><svg><path d='1'/><a/><text>label</text></svg><p>rest</p>").split() == ["label", "rest"]
    for tag in ("script", "style", "title"):
        assert text(f"<p>kept</p><{tag}>gone</{tag}><p>rest</p><{tag}>gone <p>gone</p>").split() == ["kept", "rest"]


def test_messages_against_enumeration():
    r = np.random.default_rng(0)
    parent, depth = np.array([-1, 0, 0, 1, 1, 2]), np.array([0, 1, 1, 2, 2, 2])
    unary, pair = r.normal(size=(6, 2)), r.normal(size=(6, 2, 2))
    node, edge, z = html_text.marginals(unary, pair, parent, depth)
    total, want = 0.0, np.zeros((6, 2))
    for s in range(64):
        y = [(s >> i) & 1 for i in range(6)]
        w = np.exp(sum(unary[i, y[i]] for i in range(6)) + sum(pair[i, y[parent[i]], y[i]] for i in range(1, 6)))
        total += w
        for i in range(6):
            want[i, y[i]] += w
    assert np.allclose(node, want / total) and np.isclose(z, np.log(total))
    assert np.allclose(edge[1:].sum(1), node[1:])


def test_odd_pages(spark):
    rows = [(1, "u", None), (2, None, ""), (3, "u", "<p>"), (3, "u", "<p>"), (4, "u", "<script>var a='<p>x</p>'</script><!-- x --"), (5, "u", "plain <"), (6, "u", "<article><p>Caf&eacute; &lt;b&gt;\n one<br>two.</p><p>And a second paragraph, with more words in it.</p>" + "<p>" + "long text. " * 20000 + "</article><foot")]
    got = {r.page_id: r for r in html_text.main_text(spark, spark.createDataFrame([(*r, 1) for r in rows], "page_id long, url string, html string, text int")).collect()}
    assert got[1].text == got[2].text == got[3].text == got[4].text == ""
    assert got[6].text.startswith("Café <b> one two.\n\nAnd a second paragraph, with more words in it.\n\nlong text. long")
    assert got[6].n_chars == len(got[6].text)


# quality
def test_coordinate_descent_separates():
    r = np.random.default_rng(1)
    rows = [np.unique(r.integers(0, 50, 20) + (100 if i % 2 else 0)) for i in range(80)]
    y = np.arange(80) % 2
    ratio = quality.log_count_ratio(rows, y)
    w, b = quality.dual_coordinate_descent(rows, [ratio[x] / np.sqrt(ratio[x] @ ratio[x]) for x in rows], y)
    assert all((w[x] @ ratio[x] + b > 0) == bool(t) for x, t in zip(rows, y, strict=True))


def test_quality_of_given_documents(spark):
    docs, labels = (spark.read.parquet(f"/root/testdata/sf0.01/{t}.parquet") for t in ("documents", "labels"))
    got = {r.doc_id: r for r in quality.quality_scores(spark, docs, labels).collect()}
    assert len(got) == docs.count()
    held = [(got[r.doc_id], r.quality) for r in labels.collect() if got[r.doc_id].held_out]
    assert all(g.held_out == (zlib.crc32(str(i).encode()) % 5 == 0) for i, g in got.items())
    assert np.mean([g.predicted == q for g, q in held]) > 0.95
    assert all(0 <= g.score <= 1 and g.predicted == (g.score >= 0.3) for g in got.values())


def test_quality_of_odd_rows(spark):
    docs = odd_docs(spark)
    none = spark.createDataFrame([(1, None)], "doc_id long, quality int")
    assert {r.score for r in quality.quality_scores(spark, docs, none).collect()} == {0.5}
    assert quality.quality_scores(spark, docs.limit(0), none).count() == 0


# chats
def snapshot_rows():
    r = random.Random(3)
    rows = []
    for c in range(60):
        turns = [("user" if t % 2 == 0 else None, f"t{r.randrange(3)}") for t in range(r.randint(1, 6))]
        for k in {len(turns), r.randint(1, len(turns))}:
            rows += [(1000 * k + c, t, role, text, 1) for t, (role, text) in enumerate(turns[:k])]
    return rows + rows[:5] + [(None, 0, "user", "x", 1), (7, None, "user", None, 1), (8, 0, "user", "y" * 100_000, 1), *((9, t, "user", str(t), 1) for t in range(700))]


def test_chats_against_prefix_comparison(spark):
    rows = snapshot_rows()
    by = defaultdict(set)
    for c, t, role, text, _ in rows:
        if c is not None:
            by[c].add((-1 if t is None else t, role or "unknown", text or ""))
    seqs = {c: [(a, b) for _, a, b in sorted(v)] for c, v in by.items()}
    want = set()
    for c, v in seqs.items():
        if not any((w[: len(v)] == v) and (len(w) > len(v) or d < c) for d, w in seqs.items() if d != c):
            want.add((c, len(v), "".join(f"<|{a}|>\n{b}\n" for a, b in v)))
    df = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string, place int")
    assert {tuple(r) for r in chat.chat_documents(spark, df).collect()} == want
    assert chat.chat_documents(spark, df.limit(0)).count() == 0


# shards
def test_shards():
    names = [f"n{i}" for i in range(7)]
    table = sharding.lookup_table(names, 101)
    count = np.bincount(table)
    assert count.max() - count.min() <= 1 and count.sum() == 101
    # turn by turn, by the definition
    order = {n: [(sharding._hash(n, "start") + k * (sharding._hash(n, "stride") % 100 + 1)) % 101 for k in range(101)] for n in names}
    owner = {}
    while len(owner) < 101:
        for i, n in enumerate(names):
            slot = next((x for x in order[n] if x not in owner), None)
            if slot is not None:
                owner[slot] = i
    assert [owner[i] for i in range(101)] == table
    assert sharding.moved_share(names, names[:-1], 10_007) < 0.1
    with pytest.raises(ValueError):
        sharding.lookup_table([])


def test_shard_of_each_row(spark):
    import hashlib

    names = [f"shard-{i:04d}" for i in range(64)]
    table = sharding.lookup_table(names)
    ids = [None, 0, 7, 7, -3, 2**62, 12345]
    got = sharding.sharded_documents(spark, spark.createDataFrame([(i, "x", 1) for i in ids], "doc_id long, shard string, slot int"))
    want = []
    for i in ids:
        slot = int(hashlib.md5(("\0" if i is None else str(i)).encode()).hexdigest()[:15], 16) % sharding.SLOTS
        want.append((i, slot, names[table[slot]]))
    assert sorted(map(tuple, got.collect()), key=str) == sorted(want, key=str)
    assert sharding.sharded_documents(spark, spark.createDataFrame([], "doc_id long")).count() == 0


def test_sharded_rows(spark, tmp_path):
    docs = odd_docs(spark)
    got = sharding.place(spark, docs.withColumnRenamed("lang", "shard"), "doc_id", ["a", "b", "c"])
    assert got.count() == docs.count() and got.columns[-2:] == ["slot", "shard"]
    sharding.write_shards(got, str(tmp_path / "s"), 3)
    assert spark.read.parquet(str(tmp_path / "s")).count() == docs.count()


# mixtures
def test_budgets_against_water_levels():
    r = random.Random(9)
    for _ in range(30):
        have = {(f"d{r.randrange(3)}", f"l{r.randrange(2)}", f"s{i}"): r.randrange(1, 1000) for i in range(9)}
        want_total = 0.6 * sum(have.values())
        got = mixing.leaf_budgets(have, want_total, lambda p: 1 + len(p[-1]) % 2 + (p[-1] == "s3"), 1)
        assert all(got[k] <= have[k] for k in have)
        assert abs(sum(got.values()) - want_total) <= len(have)
    # siblings take a shortage before the rest of the tree does
    got = mixing.leaf_budgets({("a", "x", "1"): 10, ("a", "x", "2"): 500, ("b", "x", "3"): 500}, 400, mixing.equal_weights, 1)
    assert got == {("a", "x", "1"): 10, ("a", "x", "2"): 190, ("b", "x", "3"): 200}


def test_prefixes_of_epochs(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    rows = docs.withColumn("n", mixing.token_count(docs.text)).collect()
    got = mixing.mixed(spark, docs, share=0.8, epochs=2).collect()
    have, used, copies = defaultdict(int), defaultdict(int), defaultdict(int)
    n = {r.doc_id: r.n for r in rows}
    domain = {r.doc_id: r._m_domain for r in got}
    leaf = {r.doc_id: (f"domain{zlib.crc32(r.source.encode()) % 4}", r.lang, r.source) for r in rows}
    assert all(leaf[i][0] == d for i, d in domain.items())
    for r in rows:
        have[leaf[r.doc_id]] += r.n
    for r in got:
        used[leaf[r.doc_id]] += n[r.doc_id]
        copies[r.doc_id] += 1
    budget = mixing.leaf_budgets(dict(have), 0.8 * sum(have.values()), mixing.equal_weights, 2)
    for k, b in budget.items():
        whole = b // have[k]
        assert used[k] <= b
        mine = [i for i in n if leaf[i] == k]
        assert {copies[i] for i in mine} <= {whole, whole + 1}
        left = [n[i] for i in mine if copies[i] == whole]
        assert not left or used[k] + max(n[i] for i in mine) > b  # a prefix: the next document didn't fit
    again = mixing.mixed(spark, docs, share=0.8, epochs=2)
    assert sorted((r.doc_id, r._m_epoch) for r in again.collect()) == sorted((r.doc_id, r._m_epoch) for r in got)


def test_mixture_of_odd_rows(spark):
    docs = odd_docs(spark)
    got = mixing.mixed(spark, docs, share=1.0, epochs=1)
    assert got.columns[: len(docs.columns)] == docs.columns and got.count() == docs.count()
    assert mixing.mixture(spark, docs.limit(0)).count() == 0


# ids
@pytest.mark.parametrize("name", ["byte_bpe_50k.json", "word_bpe_49k.json"])
def test_ids_equal_those_of_whole_texts(spark, name):
    texts = [r.text for r in spark.read.parquet(f"{SF}/documents.parquet").collect()]
    r = random.Random(1)
    some = [*" \n\tab.'é1ÄΣ|", "  ", "\n\n", "\x85", "\u3000", "\u0301", "İ", "ß", "ǅ", "\0", "the", "don't", "!!", "%%%", "<|", "中文", "😀", "\u200b"]
    texts += [*ODD, *MARKED, *("".join(r.choice(some) for _ in range(r.randrange(40))) for _ in range(3000))]
    got = tokens.encoder(name).batch(pa.array(texts, pa.string()), 7)
    assert len(got) == len(texts)
    for t, ids in zip(texts, got, strict=True):
        assert ids.tolist() == [*plain(name, t), 7]
    assert [x.tolist() for x in tokens.encoder(name).batch(pa.array([None, "", "a\nb"], pa.large_string()), 7)][:2] == [[7], [7]]


MARKED = ["a <|endoftext|> b", "<|endoftext|>", "x<|endoftext|><|endoftext|> y", "a  <|endoftext|>\n\n<|endoftext|>\tb <|startoftext|>c", "<|EndOfText|> <|end of text|> <|", "hello <|endoftext|>x"]


@pytest.mark.parametrize("name", ["byte_bpe_50k.json", "word_bpe_49k.json"])
def test_markers_get_the_ids_of_the_library(name):
    r = random.Random(6)
    texts = [*MARKED, *("".join(r.choice([" ", "\n", "a", "É", "<|endoftext|>", "<|startoftext|>", "<|", "|>"]) for _ in range(30)) for _ in range(300))]
    for t, ids in zip(texts, tokens.encoder(name).batch(pa.array(texts), 0), strict=True):
        assert ids[:-1].tolist() == plain(name, t)
    assert {"byte_bpe_50k.json": [31373, 220, 50256, 87], "word_bpe_49k.json": [3306, 49407, 343]}[name] == plain(name, MARKED[-1])


def test_cuts_inside_sentences_every_32_ids():
    r = np.random.default_rng(2)
    docs = [(i, r.integers(0, 500, n).astype("<u2")) for i, n in enumerate((96, 41, 96, 3000, 77))]
    none = np.zeros(1 << 16, bool)
    for size in (64, 96, 160):
        got, fine = (list(packing.pack_run(docs, none, size, **k)) for k in ({}, {"grid": 32}))
        assert got == fine


def exhaustive(pos, cost, size, inside=16.0):
    best = {0: 0.0}
    at = [0, *pos]
    for j, p in enumerate(pos):
        options = []
        for i in at[: j + 1]:
            if i in best and p - i <= size:
                n = p - i
                pad = packing.closing(n, size, inside)[0] if j == len(pos) - 1 else (0 if n & (n - 1) == 0 else size - n)
                options.append(best[i] + pad + (0 if j == len(pos) - 1 else cost[j]))
        best[p] = min(options)
    return best[pos[-1]]


def test_cuts_cost_no_more_than_any():
    r = random.Random(4)
    for _ in range(200):
        pos = sorted(r.sample(range(1, 90), r.randint(1, 30)))
        pos = sorted({*pos, *range(8, pos[-1], 8)})
        cost = [r.choice([0.0, 4.0, 12.0]) for _ in pos]
        cuts = packing.choose_cuts(np.array(pos), np.array(cost), 16)
        total, last = 0.0, 0
        for c in cuts:
            n = c - last
            assert 0 < n <= 16
            final = c == pos[-1]
            total += packing.closing(n, 16)[0] if final else (0 if n & (n - 1) == 0 else 16 - n) + cost[pos.index(c)]
            last = c
        assert last == pos[-1]
        assert total == exhaustive(pos, cost, 16)


@pytest.mark.parametrize("odd", [True, False])
def test_packed_ids(spark, odd):
    docs = odd_docs(spark) if odd else spark.read.parquet(f"{SF}/documents.parquet")
    got = packing.packed(spark, docs).collect()
    texts = [(r.doc_id, r.text) for r in docs.collect()]
    pieces = defaultdict(list)
    for r in got:
        pieces[r.doc_id].append(r)
    for i, t in texts:
        ids = [*plain("byte_bpe_50k.json", t), 1]
        copies = sum(x == i for x, _ in texts)
        mine = sorted(pieces[i], key=lambda r: r.start)
        assert sum(r.length for r in mine) == copies * len(ids)
        for r in mine:
            assert np.frombuffer(r.ids, "<u4").tolist() == ids[r.start : r.start + r.length] and r.doc_tokens == len(ids)
    windows = defaultdict(list)
    for r in got:
        windows[r.sequence_id].append((r.offset, r.length))
    for w in windows.values():
        at = 0
        for o, n in sorted(w):
            assert o == at
            at += n
        assert at <= 2048
    if not odd:
        full = sum(2048 if (n := sum(x for _, x in w)) & (n - 1) else n for w in windows.values())
        assert full / sum(r.length for r in got) < 1.01
    assert packing.pack_documents(spark, docs.limit(0)).count() == 0


def test_code_lengths_are_optimal_and_limited():
    r = np.random.default_rng(3)
    for n in (2, 3, 5, 9):
        w = np.zeros(16, np.int64)
        w[r.choice(16, n, replace=False)] = r.integers(1, 60, n)
        for limit in (4, 18):
            bits = huffman.code_lengths(w, limit)
            assert bits.max() <= limit and sum(2.0 ** -int(b) for b in bits if b) <= 1
        import heapq

        heap = [int(x) for x in w if x]
        heapq.heapify(heap)
        cost = 0
        while len(heap) > 1:
            a = heapq.heappop(heap) + heapq.heappop(heap)
            cost += a
            heapq.heappush(heap, a)
        assert cost == int((bits * w).sum())


@pytest.mark.parametrize("odd", [True, False])
def test_encoded_round_trip(spark, odd):
    docs = odd_docs(spark) if odd else spark.read.parquet(f"{SF}/documents.parquet")
    got = sorted(map(tuple, huffman.encoded_documents(spark, docs).collect()), key=lambda r: (r[1]))
    rows = sorted(((r.doc_id, [*plain("word_bpe_49k.json", r.text), 2]) for r in docs.collect()), key=lambda r: (r[0] is not None, r[0]))
    at, want = 0, []
    for i, ids in rows:
        want.append((i, at, len(ids), zlib.crc32(np.array(ids, "<u4").tobytes())))
        at += len(ids)
    assert got == want
    assert huffman.encoded_documents(spark, docs.limit(0)).count() == 0


def test_equal_long_rows_are_encoded_once_each(spark):
    text = "ab " * 160_000
    docs = spark.createDataFrame([(7, text)] * 12 + [(3, "x <|endoftext|> y"), (None, "n")], "doc_id long, text string").repartition(5)
    got = sorted(map(tuple, huffman.encoded_documents(spark, docs).collect()), key=lambda r: r[1])
    long, at, want = [*plain("word_bpe_49k.json", text), 2], 0, []
    for i, ids in [(None, [*plain("word_bpe_49k.json", "n"), 2]), (3, [*plain("word_bpe_49k.json", "x <|endoftext|> y"), 2]), *[(7, long)] * 12]:
        want.append((i, at, len(ids), zlib.crc32(np.array(ids, "<u4").tobytes())))
        at += len(ids)
    assert got == want


def test_files_ascend(spark):
    docs = spark.range(5000).selectExpr("(id * 7919) % 5000 as doc_id", "concat('w', id) as text")
    with common.Scratch(spark) as s:
        blocks, _ = huffman.write_ids(spark, docs, s)
        rows = sorted((r.part, r.seq, np.frombuffer(r.doc_ids, "<i8").tolist(), r._file) for r in blocks.selectExpr("*", "input_file_name() as _file").collect())
        assert [d for r in rows for d in r[2]] == list(range(5000))
        assert [r[3] for r in rows] == sorted(r[3] for r in rows) and len({r[3] for r in rows}) > 1


# pipeline
def test_pipeline_stage_by_stage(spark, tmp_path):
    import corpus_pipeline as p

    from .test_jaccard import brute

    sf = "/root/testdata/sf0.01"  # the smallest table's 80 labels are too few to learn from
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    for k, (name, stage) in enumerate(p.STAGES):
        out = stage(spark, docs, sf)
        out.write.parquet(str(tmp_path / str(k)))
        out = spark.read.parquet(str(tmp_path / str(k)))
        before = {r.doc_id: r for r in docs.collect()}
        if k < 3:
            assert out.columns == docs.columns
            after = {r.doc_id: r for r in out.collect()}
            assert set(after) < set(before) and all(before[i] == r for i, r in after.items())
        if k == 0:
            bad = {r.doc_id for r in spark.read.parquet(f"{sf}/labels.parquet").collect() if r.quality == 0}
            assert len(bad & set(after)) < 0.2 * len(bad & set(before))
        if k == 1:
            groups = brute([(i, r.text) for i, r in before.items()])
            assert set(after) == {i for i, (_, c) in groups.items() if c == i}
        if k == 3:
            assert {r.doc_id for r in out.collect()} == set(before)
        docs = out
    assert p.run(spark, sf).count() == docs.count()
