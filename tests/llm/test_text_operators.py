"""Decontamination, n-gram join, line dedup, tokenizers: against plain versions."""

import hashlib
import random

import helpers as H
import numpy as np
import pytest

from closure_engine.llm import byte_bpe, decontaminate, line_dedup, parity_join, textkit, token_counts

tokens = pytest.importorskip("closure_engine._tokenizer_assets")


def test_word_hashes_follow_the_words():
    r = random.Random(1)
    for _ in range(200):
        text = "".join(r.choice("aAbZ09 .\n\t\u00e9\u2028_-{") for _ in range(r.randint(0, 40)))
        for table, rule in ((textkit.ALNUM, H.alnum), (textkit.NONSPACE, H.spaced)):
            words = rule(text)
            h = textkit.word_hashes(text, table).tolist() if text else []
            assert len(h) == len(words)
            assert len(set(h)) == len(set(words))


def brute_contamination(texts, items, window=13):
    wins = {}
    for i, t in items:
        w = H.alnum(t)
        for k in range(max(1, len(w) - window + 1) if w else 0):
            wins.setdefault(tuple(w[k : k + window]), set()).add(str(i))
    out = []
    for t in texts:
        w, hit, ids = H.alnum(t), set(), set()
        for v, names in wins.items():
            for k in range(len(w) - len(v) + 1):
                if tuple(w[k : k + len(v)]) == v:
                    hit |= set(range(k, k + len(v)))
                    ids |= names
        out.append((len(w), len(hit), len(ids), hashlib.sha256(",".join(sorted(ids)).encode()).hexdigest(), len(hit) > 0 and 20 * len(hit) >= len(w)))
    return out


@pytest.mark.parametrize("block_bytes", [1 << 20, 200])
def test_decontamination(spark, block_bytes):
    texts = H.corpus(1, 40)
    long = texts[10] or ""
    items = [(3, long), (20, "ab"), (100, None), (7, ""), (8, "One, TWO!"), (9, "zz zz zz"), (3, "h")]
    texts += [f"{'x ' * 400}{long}", f"ONE-two {'y ' * 10}", "zz zz zz zz", "one\ntwo"]
    df, bench = H.frame(spark, texts), spark.createDataFrame(items, "item_id bigint, text string")
    got = {r.doc_id: (r.n_words, r.n_hit, r.n_items, r.items_sha256, r.contaminated) for r in decontaminate.contamination_report(df, bench, block_bytes=block_bytes).collect()}
    want = brute_contamination(texts, items)
    assert [got[i] for i in range(len(texts))] == want
    kept = decontaminate.remove_contaminated(df, bench, block_bytes=block_bytes)
    assert kept.columns == df.columns and {r.doc_id for r in kept.collect()} == {i for i, w in enumerate(want) if not w[4]}


def test_decontamination_of_nothing(spark):
    bench = spark.createDataFrame([], "item_id bigint, text string")
    assert [(r.n_words, r.n_hit) for r in decontaminate.contamination_report(H.frame(spark, ["a b"]), bench).collect()] == [(2, 0)]
    assert decontaminate.contamination_report(H.empty(spark), bench).count() == 0


@pytest.mark.parametrize("width, num", [(3, 90), (5, 80), (2, 60)])
def test_parity_join(spark, width, num):
    texts = H.corpus(width, 90)
    got = {r.doc_id: r for r in parity_join.jaccard_components(H.frame(spark, texts), width, num, 100).collect()}
    assert [got[i].component_id for i in range(len(texts))] == H.jaccard_components(texts, width, num, 100)
    assert [got[i].n_shingles for i in range(len(texts))] == [len(H.shingles(t, width)) for t in texts]


@pytest.mark.parametrize("often", [0, 3, 20])
def test_parity_join_with_frequent_keys(spark, monkeypatch, often):
    monkeypatch.setattr(parity_join, "FREQUENT", often)
    texts = H.corpus(11, 80)
    got = {r.doc_id: r.component_id for r in parity_join.jaccard_components(H.frame(spark, texts), 3, 80, 100).collect()}
    assert [got[i] for i in range(len(texts))] == H.jaccard_components(texts, 3, 80, 100)


def test_frequent_keys_and_their_ends(spark, monkeypatch):
    monkeypatch.setattr(parity_join, "FREQUENT", 2)
    texts = H.corpus(3, 60)
    join = parity_join.ParityJoin(H.frame(spark, texts), 3, 80, 100)
    every, heads = join.classes()
    reps = {r["head"] for r in heads.collect()}
    by_key = {}
    for r in every.collect():
        for key in r.segments if r.doc_id in reps and r.n_shingles else ():
            by_key.setdefault(key, []).append(r.doc_id)
    want = {(k, min(ids), max(ids)) for k, ids in by_key.items() if len(ids) > 2}
    assert want and {tuple(r) for r in join._frequent(every, heads).collect()} == want


def test_parity_join_keeps_one_of_a_group(spark):
    texts = [*(f"{'common words in one long sentence that is repeated here ' * 3}{k}" for k in range(30)), None, "", "alone"]
    df = H.frame(spark, texts)
    kept = parity_join.keep_one_per_group(df)
    assert kept.columns == df.columns
    want = H.jaccard_components(texts, 5, 80, 100)
    assert sorted(r.doc_id for r in kept.collect()) == sorted({i for i, c in enumerate(want) if i == c})
    assert parity_join.jaccard_components(H.empty(spark)).count() == 0
    twice = df.unionByName(df)
    assert parity_join.jaccard_components(twice).count() == 2 * len(texts)


def test_pigeonhole_loses_nothing():
    layout = parity_join.Layout(80, 100)
    for n in (5, 9, 40, 300, 5000):
        docs = layout.emits(np.array([n]))
        assert all(layout.segments[b][0] > a[0] for _, b, a in docs if len(b))


def brute_lines(texts, num=80, den=100):
    lines = [(i, k, frozenset(H.alnum(s))) for i, t in enumerate(texts) if t is not None for k, s in enumerate(t.split("\n"))]
    gone = {(i, k) for at, (i, k, s) in enumerate(lines) if s and any(x and den * len(s & x) >= num * len(s | x) for _, _, x in lines[:at])}
    return [None if t is None else "\n".join(s for k, s in enumerate(t.split("\n")) if (i, k) not in gone) for i, t in enumerate(texts)]


@pytest.mark.parametrize("seed, first, small", [(2, 4, 512), (5, 1, 512), (6, 1, 3)])
def test_line_dedup(spark, monkeypatch, seed, first, small):
    texts = H.corpus(seed, 70, 40)
    df = H.frame(spark, texts)
    monkeypatch.setattr(line_dedup.LineDedup.__init__, "__defaults__", (80, 100, first))
    monkeypatch.setattr(line_dedup, "SMALL", small)
    out = line_dedup.dedup_lines(df)
    assert out.columns[: len(df.columns)] == df.columns
    got = {r.doc_id: r for r in out.collect()}
    want = brute_lines(texts)
    # an empty string cannot tell one empty line from none
    assert [got[i].text for i in range(len(texts))] == want
    assert all(got[i]["__n_lines"] == (0 if t is None else t.count("\n") + 1) for i, t in enumerate(texts))
    assert [bool(got[i]["__emptied"]) for i in range(len(texts))] == [w is not None and w != t and not H.alnum(w) for t, w in zip(texts, want, strict=True)]


def test_line_dedup_of_repeated_rows_and_nothing(spark):
    df = H.frame(spark, ["same line here now ok", "same line here now ok"])
    twice = df.where("doc_id = 0").unionByName(df.where("doc_id = 0"))
    assert {r.text for r in line_dedup.dedup_lines(twice).collect()} == {"same line here now ok"}
    assert sorted(r.text for r in line_dedup.dedup_lines(df).collect()) == ["", "same line here now ok"]
    assert line_dedup.dedup_lines(H.empty(spark)).count() == 0


def test_words_with_hot_buckets_cut(spark, monkeypatch):
    level = np.full(1 << line_dedup.SKETCH_BITS, 40, dtype=np.uint8)
    assert (line_dedup._blocks(level) == 1).all()
    level[:] = 240
    assert (line_dedup._blocks(level) > 1).all()
    texts = H.corpus(8, 50, 30)
    monkeypatch.setattr(line_dedup, "BUCKET", 2)
    got = {r.doc_id: r.text for r in line_dedup.dedup_lines(H.frame(spark, texts)).collect()}
    assert [got[i] for i in range(len(texts))] == brute_lines(texts)


ODD = [None, "", " ", "a", "  two  spaces ", "x" * 700, " " * 400, "\n\n\tq", "<|endoftext|><s>", "日本語の🎉文" * 30, "it's 12345 o'clock!!", "\u2581mark \u2581", "é" * 300, "word " * 4000]


def test_byte_bpe_round_trip(spark):
    import tiktoken

    ranks = byte_bpe.read_ranks(tokens.path("byte_bpe_50k.tiktoken"))
    plain = tiktoken.Encoding("own", pat_str=tokens.PATTERN, mergeable_ranks=ranks, special_tokens={})
    df = H.frame(spark, ODD)
    coded = byte_bpe.encode(df, tokens.path("byte_bpe_50k.tiktoken"), tokens.PATTERN)
    back = {r.doc_id: r for r in byte_bpe.decode(coded, tokens.path("byte_bpe_50k.tiktoken"), tokens.PATTERN).collect()}
    short = {r.doc_id: r for r in byte_bpe.encoding_digests(df, tokens.path("byte_bpe_50k.tiktoken"), tokens.PATTERN).collect()}
    for i, t in enumerate(ODD):
        ids = plain.encode_ordinary(t or "")
        assert back[i].ids == ids and bytes(back[i].decoded) == (t or "").encode()
        assert short[i].n_tokens == len(ids) and short[i].ids_sha256 == hashlib.sha256(" ".join(map(str, ids)).encode()).hexdigest()
        assert short[i].decoded_sha256 == hashlib.sha256((t or "").encode()).hexdigest()
    assert byte_bpe.encoding_digests(H.empty(spark), tokens.path("byte_bpe_50k.tiktoken"), tokens.PATTERN).count() == 0


def test_trees_agree():
    ranks = byte_bpe.read_ranks(tokens.path("byte_bpe_50k.tiktoken"))
    m = byte_bpe.Merges(ranks)
    r = random.Random(3)
    pieces = ["".join(r.choice("abcdethein \u00e9") for _ in range(r.randint(2, 30))).encode()[:60] for _ in range(200)]
    pieces = [p for p in pieces if len(p) > 1]
    length = np.array([len(p) for p in pieces])
    ids, count = byte_bpe.encode_side_by_side(np.frombuffer(b"".join(pieces), dtype=np.uint8), np.cumsum(length) - length, length, m)
    assert [x.tolist() for x in np.split(ids, np.cumsum(count)[:-1])] == [byte_bpe.encode_alone(p, m) for p in pieces]


def test_byte_bpe_forgets_and_learns_again(monkeypatch):
    import tiktoken

    ranks = byte_bpe.read_ranks(tokens.path("byte_bpe_50k.tiktoken"))
    plain = tiktoken.Encoding("own", pat_str=tokens.PATTERN, mergeable_ranks=ranks, special_tokens={})
    monkeypatch.setattr(byte_bpe, "CACHE", 40)
    codec, r = byte_bpe.Codec(ranks, tokens.PATTERN), random.Random(8)
    for _ in range(30):
        texts = ["", *(" ".join(r.choice(["aqua", "Zug", "xyzzy" * r.randint(1, 40), "9", "é"]) + str(r.randrange(50)) for _ in range(r.randint(0, 30))) for _ in range(5))]
        ids, begin = codec.encode(texts)
        assert [ids[a:b].tolist() for a, b in zip(begin[:-1], begin[1:], strict=True)] == [plain.encode_ordinary(t) for t in texts]


def test_byte_bpe_on_every_document(spark, sf):
    import tiktoken

    ranks = byte_bpe.read_ranks(tokens.path("byte_bpe_50k.tiktoken"))
    plain = tiktoken.Encoding("own", pat_str=tokens.PATTERN, mergeable_ranks=ranks, special_tokens={})
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    docs = docs.unionByName(docs.where("doc_id < 5"))  # repeated rows
    want = []
    for r in docs.collect():
        ids = plain.encode_ordinary(r.text or "")
        want.append((r.doc_id, len(ids), hashlib.sha256(" ".join(map(str, ids)).encode()).hexdigest(), hashlib.sha256((r.text or "").encode()).hexdigest()))
    assert sorted(tuple(r) for r in byte_bpe.encoding_digests(docs, tokens.path("byte_bpe_50k.tiktoken"), tokens.PATTERN).collect()) == sorted(want)


@pytest.mark.parametrize("name", ["piece_bpe_32k.model", "word_bpe_49k.json", "byte_bpe_50k.json"])
def test_token_counts(spark, monkeypatch, name):
    path = tokens.path(name)
    if name.endswith(".model"):
        import sentencepiece

        model = sentencepiece.SentencePieceProcessor(model_file=path)
        count = lambda t: len(model.encode(t))
    else:
        from tokenizers import Tokenizer

        model = Tokenizer.from_file(path)
        count = lambda t: len(model.encode(t, add_special_tokens=False).ids)
    got = {r.doc_id: (r.n_bytes, r.n_tokens, r.over_limit) for r in token_counts.count_tokens(H.frame(spark, ODD), path, 100).collect()}
    for i, t in enumerate(ODD):
        n = count(t or "")
        assert got[i] == (len((t or "").encode()), n, n > 100)
    assert token_counts.count_tokens(H.empty(spark), path).count() == 0


def test_safe_parts():
    import sentencepiece

    model = sentencepiece.SentencePieceProcessor(model_file=tokens.path("piece_bpe_32k.model"))
    r = random.Random(1)
    for _ in range(100):
        text = "".join(r.choice([" ", "  ", "a", "the", "\n", "\u2581", "é", "<s>", " x"]) for _ in range(150))
        assert sum(len(model.encode(p)) for p in token_counts.safe_parts(text, 7)) == len(model.encode(text))
