"""Long words, names that operators use themselves, repeated rows, null ids, very long texts, empty tables."""

import hashlib
import random

import helpers as H
import numpy as np
import pytest
from pyspark.sql import functions as F
from test_text_operators import brute_contamination, brute_lines

from closure_engine.llm import byte_bpe, chat_format, decontaminate, embed_dedup, line_dedup, parity_join, sharding, textkit, token_counts, toxicity, url_rules

tokens = pytest.importorskip("closure_engine._tokenizer_assets")


def thue_morse(n: int, a: str, b: str) -> str:
    return "".join((a, b)[k.bit_count() & 1] for k in range(n))


@pytest.mark.parametrize("n", [64, 1024, 4096])
def test_long_words_that_cancel_in_polynomials(spark, n):
    one, two = thue_morse(n, "a", "b"), thue_morse(n, "b", "a")
    assert textkit.word_hashes(one)[0] != textkit.word_hashes(two)[0]
    texts = [one, two]
    assert [r.text for r in line_dedup.dedup_lines(H.frame(spark, texts)).orderBy("doc_id").collect()] == texts
    assert [r.component_id for r in parity_join.jaccard_components(H.frame(spark, texts)).orderBy("doc_id").collect()] == [0, 1]
    bench = spark.createDataFrame([(1, one)], "item_id bigint, text string")
    assert [r.n_hit for r in decontaminate.contamination_report(H.frame(spark, texts), bench).orderBy("doc_id").collect()] == [1, 0]


def test_hashes_of_similar_words():
    r = random.Random(6)
    words = {"".join(r.choice("ab") for _ in range(r.choice([1, 3, 7, 8, 9, 15, 16, 17, 40, 255, 256, 257, 300]))) for _ in range(20000)}
    words |= {"a" * k for k in range(1, 700)} | {"é" * k for k in range(1, 200)}
    h = textkit.word_hashes(" ".join(sorted(words)))
    assert len(set(h.tolist())) == len(words)
    alone = [int(textkit.word_hashes(w)[0]) for w in sorted(words)[:300]]
    assert alone == h[:300].tolist()


def test_windows_are_compared_byte_by_byte(spark, monkeypatch):
    """With hashes that tell almost nothing apart, the result stays right."""
    monkeypatch.setattr(textkit, "hash_runs", lambda low, starts, ends: (ends - starts).astype(np.uint64))
    texts, items = H.corpus(4, 25), [(1, "ab cd ef gh"), (2, "x y z"), (3, None)]
    items.append((4, texts[12] or "a b"))
    found = decontaminate.cut_windows(spark.createDataFrame(items, "item_id string, text string").toArrow(), 13)
    known = decontaminate.vocabulary(found, 3)
    index = decontaminate.build_index(found, 3, known, {q: np.zeros(len(v), dtype=np.int64) for q, v in known.items()})
    for t in texts:
        raw = np.frombuffer((t or "").encode(), dtype=np.uint8)
        words = textkit.split_words(raw, np.array([0, len(raw)]), textkit.ALNUM)
        own, w = H.alnum(t), index.windows
        for start, win in zip(*decontaminate.occurrences(words, textkit.LOWER[raw], index), strict=True):
            p, n = w.begin[win], w.size[win]
            theirs = [bytes(w.low[a:b]).decode() for a, b in zip(w.words.starts[p : p + n], w.words.ends[p : p + n], strict=True)]
            assert own[start : start + n] == theirs


CLASH = ["text_", "n_words", "hit_words", "item_ids", "id_", "mark", "lost", "p", "__p", "__text", "__n_lines", "__n_removed", "__emptied", "__id", "__mark", "__gone", "__dc_hits", "body", "Hit_Words2"]


def clashing(spark, texts):
    return H.frame(spark, texts, extra=False).withColumns({c: F.concat(F.lit(f"{c}:"), F.col("doc_id").cast("string")) for c in CLASH})


def kept_columns(df, out):
    rows = out.collect()
    assert out.columns == df.columns
    assert all(r[c] == f"{c}:{r.doc_id}" for r in rows for c in CLASH)
    return rows


def test_columns_of_any_name(spark):
    import corpus_pipeline as P

    texts = H.corpus(5, 30)
    df = clashing(spark, texts)
    bench = spark.createDataFrame([(0, texts[12])], "item_id bigint, text string")
    labels = spark.createDataFrame([(i, 1, i % 2) for i in range(20)], "doc_id bigint, quality int, toxic int")
    want = brute_contamination(texts, [(0, texts[12])])
    assert {r.doc_id for r in kept_columns(df, decontaminate.remove_contaminated(df, bench))} == {i for i, w in enumerate(want) if not w[4]}
    kept_columns(df, toxicity.remove_toxic(df, labels))
    kept_columns(df, parity_join.keep_one_per_group(df))
    rows = kept_columns(df, P.drop_repeated_lines(spark, df, ""))
    lines = brute_lines(texts)
    assert {r.doc_id: r.text for r in rows} == {i: t for i, t in enumerate(lines) if t == texts[i] or H.alnum(t)}
    with pytest.raises(ValueError):
        line_dedup.dedup_lines(df)


def test_counters_are_added_up_in_steps(spark, monkeypatch):
    monkeypatch.setattr(line_dedup, "FAN_IN", 2)
    texts = H.corpus(9, 60, 30)
    df = H.frame(spark, texts).repartition(9)
    level = line_dedup.LineDedup(df)
    assert level.level.value.max() > 1 and sum(len(H.alnum(t)) for t in texts) <= level.parts * line_dedup.WORDS_PER_PART
    got = {r.doc_id: r.text for r in line_dedup.dedup_lines(df).collect()}
    assert [got[i] for i in range(len(texts))] == brute_lines(texts)


def test_null_ids_and_repeated_rows(spark):
    base = "the same passage of ten words stands here once more ok"
    rows = [(None, base), (None, base), (None, "other text"), (5, base), (5, base), (6, f"{base} tail"), (7, None)]
    df = spark.createDataFrame([(i, t, "en", "s", 1) for i, t in rows], H.DOCS)
    key = lambda r: (r.doc_id is None, r.doc_id or 0)
    joined = sorted(parity_join.jaccard_components(df, 3, 50, 100).collect(), key=key)
    assert [(r.doc_id, r.component_id) for r in joined] == [(5, 5), (5, 5), (6, 5), (7, 7), *[(None, None)] * 3]
    assert parity_join.keep_one_per_group(df, 3, 50, 100).count() == 6
    out = line_dedup.dedup_lines(df).collect()
    assert sorted((r.doc_id or -1, r.text) for r in out if r.text) == [(-1, "other text"), (-1, base), (-1, base)]
    bench = spark.createDataFrame([(None, base), (None, base), (1, base)], "item_id bigint, text string")
    report = decontaminate.contamination_report(df, bench).collect()
    assert sorted((r.n_hit, r.n_items) for r in report) == [(0, 0), (0, 0), *[(11, 2)] * 5]
    shards = sharding.shard_documents(df, 16).collect()
    assert len(shards) == len(rows) and len({r.shard for r in shards if r.text_crc32 == shards[0].text_crc32}) == 1
    labels = spark.createDataFrame([(5, 0, 1), (5, 0, 1), (6, 1, 0)], "doc_id bigint, quality int, toxic int")
    assert toxicity.toxicity_report(df, labels).count() == len(rows)
    counted = token_counts.count_tokens(df, tokens.path("piece_bpe_32k.model")).collect()
    assert len({(r.n_bytes, r.n_tokens) for r in counted if r.doc_id == 5}) == 1 and len(counted) == len(rows)


def test_very_long_texts(spark):
    r = random.Random(11)
    long = " ".join("".join(r.choice("abcdefghij") for _ in range(r.randint(1, 9))) for _ in range(60_000))
    near = long[:-40] + " one two"
    lines = long.replace(" ", "\n", 20)
    texts = [long, near, lines, "x" * 200_000, "short text"]
    df = H.frame(spark, texts)
    assert [x.component_id for x in parity_join.jaccard_components(df).orderBy("doc_id").collect()] == H.jaccard_components(texts, 5, 80, 100)
    item = " ".join(long.split()[30_000:30_020])
    bench = spark.createDataFrame([(1, item)], "item_id bigint, text string")
    assert [x.n_hit for x in decontaminate.contamination_report(df, bench).orderBy("doc_id").collect()] == [20, 20, 20, 0, 0]
    assert [x.text for x in line_dedup.dedup_lines(df).orderBy("doc_id").collect()] == brute_lines(texts)
    for x in byte_bpe.encoding_digests(df, tokens.path("byte_bpe_50k.tiktoken"), tokens.PATTERN).collect():
        assert x.decoded_sha256 == hashlib.sha256(texts[x.doc_id].encode()).hexdigest()
    talk = spark.createDataFrame([(1, 0, "user", long), (1, 1, "assistant", near)], "conv_id bigint, turn bigint, role string, text string")
    back = chat_format.read_back(chat_format.format_conversations(talk)).first()
    assert [t.text for t in back.turns] == [long, near] and back.losses == [near]


def test_empty_tables(spark):
    none = H.empty(spark)
    labels = spark.createDataFrame([(1, 1, 0)], "doc_id bigint, quality int, toxic int")
    assert toxicity.toxicity_report(none, labels).count() == 0
    assert toxicity.remove_toxic(none, labels).columns == none.columns
    some = H.frame(spark, ["a", None])
    assert toxicity.remove_toxic(some, labels.limit(0)).count() == 2
    assert url_rules.judge_urls(spark.createDataFrame([], "page_id bigint, url string"), url_rules.HOST_RULES).count() == 0


def test_repeated_urls_and_vectors(spark):
    pages = spark.createDataFrame([(1, "http://a.org/x"), (1, "http://a.org/x"), (None, None)], "page_id bigint, url string")
    assert [r.rule for r in url_rules.judge_urls(pages, url_rules.HOST_RULES).where("page_id = 1").collect()] == ["org/", "org/"]
    rows = [(1, [1.0, 0.0], 0), (1, [1.0, 0.0], 0), (1, [0.0, 1.0], 0), (2, [0.0, 1.0], 0), (3, [1.0, 1.0], 0)]
    found = embed_dedup.embedding_components(spark.createDataFrame(rows, "vec_id bigint, embedding array<float>, label int"), recall=0.99999).collect()
    assert len(found) == 5 and {(r.vec_id, r.component_id) for r in found} == {(1, 1), (2, 1), (3, 3)}


def test_counts_on_every_document(spark, sf):
    import sentencepiece

    path = tokens.path("piece_bpe_32k.model")
    model = sentencepiece.SentencePieceProcessor(model_file=path)
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    want = sorted((r.doc_id, len((r.text or "").encode()), len(model.encode(r.text or ""))) for r in docs.collect())
    assert sorted((r.doc_id, r.n_bytes, r.n_tokens) for r in token_counts.count_tokens(docs, path).collect()) == want


def test_batches_by_bytes():
    parts = ["é" * 50, "a" * 50, "b" * 100, "日" * 10]
    got = [p for _, p in token_counts.byte_batches(parts, lambda t: iter((t,)), 100)]
    assert got == [[parts[0]], [parts[1], parts[2]], [parts[3]]]


def test_pipeline_with_odd_rows(spark, tmp_path):
    import corpus_pipeline as P

    texts = [None, "", "plain words of a clean text", "plain words of a clean text", "?!"]
    df = clashing(spark, texts)
    odd = df.unionByName(df.where("doc_id = 2")).unionByName(df.where("doc_id = 4").withColumn("doc_id", F.lit(None).cast("long")))
    for name, table in (("documents", odd), ("labels", spark.createDataFrame([(2, 1, 0)], "doc_id bigint, quality int, toxic int")), ("benchmark", spark.createDataFrame([], "item_id bigint, text string"))):
        table.write.parquet(f"{tmp_path}/full/{name}.parquet")
        table.limit(0).write.parquet(f"{tmp_path}/none/{name}.parquet")
    assert sorted((r.doc_id is None, r.doc_id or 0) for r in P.run(spark, f"{tmp_path}/full").collect()) == [(False, 0), (False, 1), (False, 2), (False, 2), (False, 4), (True, 0)]
    assert P.run(spark, f"{tmp_path}/none").count() == 0


def test_parity_join_stores_no_segments_and_leaves_little(spark, monkeypatch):
    """No table of the join holds the segments, and only those that its result reads are left."""
    rng = random.Random(5)
    texts = [" ".join(rng.choices("abcdefghijklmnop", k=60)) for _ in range(30)]
    texts += [t + " z" for t in texts[:10]]
    join = parity_join.ParityJoin(H.frame(spark, texts), 3, 80, 100)
    stored, keep, deleted = {}, join.scratch.keep, set()
    drop = join.scratch.drop

    def watch(df, name):
        stored[name] = df.columns
        return keep(df, name)

    def watch_drop(*frames):
        deleted.update(join.scratch.paths[id(f)].rsplit("/", 1)[1].rsplit("-", 1)[0] for f in frames if id(f) in join.scratch.paths)
        drop(*frames)

    monkeypatch.setattr(join.scratch, "keep", watch)
    monkeypatch.setattr(join.scratch, "drop", watch_drop)
    rows, links = join.run()
    assert not any("segments" in columns for columns in stored.values())
    assert {"needed", "sets", "close", "shared", "members", "stars", "open", "across"} <= deleted
    assert {(r.doc_id, r.component_id) for r in rows.collect() if r.doc_id != r.component_id} == {(30 + k, k) for k in range(10)}
    assert links.count() == 10


def test_near_duplicate_stage_on_planted_copies(spark, sf):
    import corpus_pipeline as P

    r = random.Random(12)
    word = lambda: "".join(r.choice("abcdefghijklmnop") for _ in range(r.randint(2, 8)))
    clean = [" ".join(word() for _ in range(120)) for _ in range(40)]
    near = [t.rsplit(" ", 3)[0] + f" {word()}" for t in clean[:15]]
    df = H.frame(spark, clean + near)
    assert {x.doc_id for x in P.drop_near_duplicates(spark, df, sf).collect()} == set(range(40))
