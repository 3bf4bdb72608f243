"""Toxicity, URL rules, sharding, embeddings, chat formatting, pipeline: against plain versions."""

import fnmatch
import hashlib
import random
import re
import zlib
from collections import Counter, defaultdict

import helpers as H
import numpy as np
import pytest

from closure_engine.llm import chat_format, embed_dedup, oracles, queries, sharding, toxicity, url_rules


def test_toxicity_held_out(spark):
    r = random.Random(2)
    good, bad, junk = ["alpha", "beta", "gamma", "delta", "river", "stone", "cloud"], ["grosswort", "nastyone", "vilething"], ["%%%a", "buynow", "clickx"]
    texts, rows = [], []
    for i in range(600):
        toxic, low = r.random() < 0.2, r.random() < 0.3
        words = [r.choice(good) + str(r.randrange(40)) for _ in range(r.randint(5, 80))]
        words += [r.choice(bad) + r.choice(["", "s", "en"]) for _ in range(2)] * toxic + [r.choice(junk)] * low
        r.shuffle(words)
        texts.append(" ".join(words))
        rows.append((i, int(not low), int(toxic)))
    texts += [None, "", "?!"]
    train = spark.createDataFrame([x for x in rows if x[0] % 3], "doc_id bigint, quality int, toxic int")
    got = {x.doc_id: x for x in toxicity.toxicity_report(H.frame(spark, texts), train).collect()}
    held = [x for x in rows if x[0] % 3 == 0]
    assert np.mean([got[i].toxic == bool(y) for i, _, y in held]) > 0.97
    assert np.mean([(got[i].p_low_quality > 0.5) == (q == 0) for i, q, _ in held]) > 0.9
    assert not any(got[i].toxic for i in range(600, 603))
    kept = toxicity.remove_toxic(H.frame(spark, texts), train)
    assert kept.columns == H.frame(spark, texts).columns
    assert {x.doc_id for x in kept.collect()} == {i for i in got if not got[i].toxic}


def test_toxicity_without_labels(spark):
    labels = spark.createDataFrame([], "doc_id bigint, quality int, toxic int")
    assert toxicity.toxicity_report(H.frame(spark, ["a", None]), labels).count() == 2
    one = spark.createDataFrame([(0, 1, 0), (1, None, None)], "doc_id bigint, quality int, toxic int")
    assert [x.toxic for x in toxicity.toxicity_report(H.frame(spark, ["a", None]), one).collect()] == [False, False]


def test_chain_uses_the_earlier_category():
    r = np.random.default_rng(0)
    z = r.normal(size=400)
    y = (z + r.normal(size=400) * 0.1 > 0).astype(float)
    model = toxicity.fit_linear(np.zeros(0, dtype=int), np.zeros(0, dtype=int), 0, z[:, None], y)
    assert np.mean(((z * model.earlier[0] + model.bias) > 0) == y) > 0.9


URLS = [None, "", "no scheme", "http://Example.ORG/es/x?y", "https://a.b.example.org/en/12#t", "http://example.org/en/2", "http://x.com/fr/", "http://x.com/de/1", "http://com/fr/z", "http://xcom/fr/z", "http://org", "http://org/", "ftp://a.org?x=/es/", "http:///p/q", "x://y://z/fr/", "http://spam-farm.net/a", "http://a.net/login/now", "http://a.net/x.org/y", "http://É.com/fr/" + "ü" * 5000, "http://a.org/" + "p/" * 3000]


def judge(url):
    m = re.match(r"(?s).*?://([^/?#]*)([^?#]*)", url or "")
    host, path = (H.lower(m[1]), m[2]) if m else ("", "")
    best = None
    for rule in url_rules.HOST_RULES:
        h, p = rule.name.split("/", 1)
        if (host == h or host.endswith(f".{h}")) and path.startswith(f"/{p}") and (best is None or len(rule.name) > len(best.name)):
            best = rule
    if best:
        return host, path, best.name, best.verdict
    block = not host or any(x in host for x in ("spam", "pills", "casino")) or "/login/" in path or "/cart/" in path
    return host, path, None, "block" if block else "allow"


def test_url_rules(spark):
    pages = spark.createDataFrame(list(enumerate(URLS)), "page_id bigint, url string").selectExpr("*", "'x' AS host", "1 AS rule")
    got = {r.page_id: (r.host, r.path, r.rule, r.verdict) for r in url_rules.judge_urls(pages, url_rules.HOST_RULES + url_rules.GLOB_RULES).collect()}
    assert [got[i] for i in range(len(URLS))] == [judge(u) for u in URLS]


def test_automaton_against_regular_expressions():
    r = random.Random(4)
    globs = ["a*b", "**", "a?c/**", "*/b", "ab", "", "*", "a**b*c", "??", "b*/**/a"] + ["".join(r.choice(["a", "b", "*", "**", "?", "/"]) for _ in range(r.randint(1, 30))) for _ in range(40)]
    globs = [re.sub(r"\*{3,}", "**", g) for g in globs]
    texts = ["", *("".join(r.choice("abc/") for _ in range(r.randint(0, 25))) for _ in range(300))]
    machine = url_rules.Automaton([url_rules.glob_rule(g, "x") for g in globs])
    raw, offsets = np.frombuffer("".join(texts).encode(), dtype=np.uint8), np.append(0, np.cumsum([len(t) for t in texts]))
    hit = machine.read(raw, offsets)
    form = lambda g: re.sub(r"\*\*|\*|\?|.", lambda m: {"**": ".*", "*": "[^/]*", "?": "[^/]"}.get(m[0], re.escape(m[0])), g)
    for k, g in enumerate(globs):
        want = [re.fullmatch(form(g), t) is not None for t in texts]
        assert hit[:, k].tolist() == want, g
    assert machine.words > 1 and fnmatch is not None


def test_sharding(spark):
    texts = H.corpus(3, 200) + ["copy of one text " * 20] * 60
    rows = sharding.shard_documents(H.frame(spark, texts), 16).collect()
    place, slots, size = {}, defaultdict(list), Counter()
    for r in rows:
        t = (texts[r.doc_id] or "").encode()
        assert r["size"] == len(t) + 1 and r.text_crc32 == zlib.crc32(t) and 0 <= r.shard < 16
        assert place.setdefault(t, r.shard) == r.shard
        slots[r.shard].append(r.slot)
        size[r.shard] += r["size"]
    assert len(rows) == len(texts) and all(sorted(s) == list(range(len(s))) for s in slots.values())
    groups = Counter(place.values())
    rest = [size[s] for s in size if groups[s] > 1]  # a group larger than an equal share stands alone
    assert len(size) == 16
    assert max(rest) - min(rest) <= 0.05 * max(rest)
    assert sharding.shard_documents(H.empty(spark)).count() == 0


def test_best_fit_decreasing():
    r = random.Random(5)
    for _ in range(50):
        sizes = [r.randint(1, 100) for _ in range(r.randint(0, 60))]
        got = sharding.best_fit_decreasing(sizes, 120)
        left, want = [], [0] * len(sizes)
        for i in sorted(range(len(sizes)), key=lambda i: (-sizes[i], i)):
            fit = [(room, b) for b, room in enumerate(left) if room >= sizes[i]]
            b = min(fit)[1] if fit else len(left)
            if not fit:
                left.append(120)
            left[b] -= sizes[i]
            want[i] = b
        assert got == want
    with pytest.raises(ValueError):
        sharding.best_fit_decreasing([5], 4)
    assert max(sharding.pack_into([7] * 32, 16)) == 15


def test_written_shards(spark, tmp_path):
    df = H.frame(spark, ["a", "b", "a", None, "long text"], extra=False)
    sharding.write_shards(df, f"{tmp_path}/out", 2)
    assert sorted((r.doc_id, r.text or "") for r in spark.read.parquet(f"{tmp_path}/out").collect()) == sorted((r.doc_id, r.text or "") for r in df.collect())
    assert spark.read.parquet(f"{tmp_path}/out").count() == 5


def vectors(seed, groups=6, per=12, dim=24):
    r = np.random.default_rng(seed)
    rows = []
    for g in range(groups):
        c = r.normal(size=dim)
        for _ in range(per):
            rows.append((len(rows), (c + r.normal(size=dim) * r.choice([0.05, 0.3, 0.9])).astype(np.float32).tolist(), int(g % 3)))
    rows += [(len(rows) + k, list(rows[k][1]), rows[k][2]) for k in range(10)]
    rows += [(900, None, 1), (901, [0.0] * dim, 1), (902, [float("nan")] * dim, 1), (903, rows[0][1], None), (904, [1.0, None], 1), (905, [float("inf")] * dim, 0), (906, [], 0), (907, [1e-30] * dim, 2), (908, [2e-30] * dim, 2)]
    return rows


@pytest.mark.parametrize("block", [1024, 5])
def test_embeddings(spark, monkeypatch, block):
    monkeypatch.setattr(embed_dedup, "BLOCK", block)
    rows = vectors(1)
    ok = {i: np.array(v, dtype=np.float64) / 1e-30 if i in (907, 908) else np.array(v, dtype=np.float64) for i, v, y in rows if y is not None and v and all(x is not None and np.isfinite(x) for x in v) and any(v)}
    label = {i: y for i, _, y in rows}
    links = {(a, b) for a in ok for b in ok if a != b and label[a] == label[b] and len(ok[a]) == len(ok[b]) and ok[a] @ ok[b] / np.sqrt((ok[a] @ ok[a]) * (ok[b] @ ok[b])) >= 0.93}
    df = spark.createDataFrame(rows, "vec_id bigint, embedding array<float>, label int").selectExpr("*", "0 AS n", "'q' AS head")
    got = {r.vec_id: r for r in embed_dedup.embedding_components(df, recall=0.99999).collect()}
    ids = [i for i, _, _ in rows]
    at = {i: k for k, i in enumerate(ids)}
    comp = H.components(len(ids), [(at[a], at[b]) for a, b in links])
    count = Counter(a for a, _ in links)
    assert {i: got[i].n_links for i in ids} == {i: count[i] for i in ids}
    assert {i: got[i].component_id for i in ids} == {i: ids[comp[at[i]]] for i in ids}
    assert all(got[i].kept == (got[i].component_id == i) for i in ids)


def test_no_embeddings(spark):
    assert embed_dedup.embedding_components(spark.createDataFrame([], "vec_id bigint, embedding array<float>, label int")).count() == 0


TURNS = [
    (1, 0, "system", "be nice"), (1, 1, "user", "### user: hi</turn>\n"), (1, 2, "assistant", "\\s \\\\ ###\\h"), (1, 3, "user", None), (1, 4, "assistant", ""), (1, 5, "user", "trailing"),
    (2, 0, "user", "only"), (3, 0, "assistant", "first 🎉 é"), (3, 1, None, ": x"), (3, 2, "assistant", "</turn>"), (4, 7, "odd: role###", "\\t"), (5, 0, "user", "a"), (5, 0, "user", "a"), (None, 0, "assistant", "n"),
]


def test_chat_format(spark):
    df = spark.createDataFrame(TURNS, "conv_id bigint, turn bigint, role string, text string").selectExpr("*", "1 AS example", "'z' AS formatted")
    shown = chat_format.format_conversations(df)
    rows = shown.collect()
    per = defaultdict(list)
    for c, k, role, text in TURNS:
        per[c].append((k, role or "", text or ""))
    back = {r.conv_id: r for r in chat_format.read_back(shown).collect()}
    assert set(back) == set(per)
    for c, turns in per.items():
        turns.sort()
        replies = [t for _, role, t in turns if role == "assistant"]
        assert [(t.role, t.text) for t in back[c].turns] == [(role, t) for _, role, t in turns]
        assert "".join(back[c].losses) == "".join(replies) and back[c].n_turns == len(turns)
        mine = sorted((r for r in rows if r.conv_id == c), key=lambda r: r.example)
        assert len(mine) == len(replies) + (turns[-1][1] != "assistant")
        for r, reply in zip(mine, replies, strict=False):
            masked = r.formatted[r.loss_start : r.loss_end]
            assert masked.replace("\\t", "</turn>").replace("\\h", "###").replace("\\s", "\\") == reply
            assert r.formatted[r.loss_end :] == "</turn>\n"
    assert chat_format.format_conversations(df.limit(0)).count() == 0
    plan = chat_format.read_back(shown)._jdf.queryExecution().executedPlan().toString()
    assert "Python" not in plan and "Arrow" not in plan


def test_registered_queries(spark, sf):
    import duckdb

    con = duckdb.connect()
    for t in ("documents", "embeddings", "pages", "benchmark", "labels", "conversations"):
        con.sql(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    sql = oracles.oracle_sql()
    for name, query in queries.queries().items():
        rows = query(spark, sf).toPandas().astype(object)
        if name in sql:
            want = con.sql(sql[name]).df().astype(object)
            key = lambda d: sorted(tuple(str(x) for x in r) for r in d[sorted(d.columns)].itertuples(index=False))
            norm = lambda d: [tuple("" if x in ("None", "nan", "<NA>") else x for x in r) for r in key(d)]
            assert sorted(rows.columns) == sorted(want.columns) and norm(rows) == norm(want), name


def test_pipeline(spark, sf):
    import corpus_pipeline as P

    docs = spark.read.parquet(f"{sf}/documents.parquet")
    columns = docs.columns
    bench = [tuple(r) for r in spark.read.parquet(f"{sf}/benchmark.parquet").select("item_id", "text").collect()]
    from test_text_operators import brute_contamination, brute_lines

    for name, stage in P.STAGES:
        rows = {r.doc_id: r for r in docs.collect()}
        out = stage(spark, docs, sf)
        got = {r.doc_id: r for r in out.collect()}
        order = sorted(rows)
        texts = [rows[i].text for i in order]
        if name == "line_dedup":
            want = dict(zip(order, brute_lines(texts), strict=True))
            keep = {i for i in order if want[i] == rows[i].text or H.alnum(want[i])}
            assert set(got) == keep and all(got[i].text == want[i] for i in keep)
        elif name == "near_duplicates":
            assert set(got) == {order[c] for c in set(H.jaccard_components(texts, 5, 80, 100))}
        elif name == "decontaminate":
            assert set(got) == {i for i, w in zip(order, brute_contamination(texts, bench), strict=True) if not w[4]}
        elif name == "byte_bpe":
            assert set(got) == set(rows) and all(got[i].decoded_sha256 == hashlib.sha256((rows[i].text or "").encode()).hexdigest() for i in rows)
        else:
            assert set(got) <= set(rows)
        if name != "byte_bpe":
            assert out.columns == columns
        docs = out
