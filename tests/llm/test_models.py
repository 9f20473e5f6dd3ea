"""Classifiers, the language model, URL filters, WARC and the pipeline."""

import math
import zlib
from collections import Counter

import numpy as np
import pytest

from graphcarve.llm import class_lm, quality_classifier, quality_rules, toxicity, url_filter, warc

from .test_helpers import rows_by_id, text_of


def held(i, modulus, remainder):
    return zlib.crc32(str(i).encode()) % modulus == remainder


@pytest.mark.parametrize(("module", "label", "modulus", "remainder", "least"), [(toxicity, "toxic", 4, 2, 0.93), (quality_classifier, "quality", 5, 0, 0.95)])
def test_held_out_accuracy(spark, small, labels, module, label, modulus, remainder, least):
    truth = {r["doc_id"]: r[label] for r in labels.collect()}
    got = rows_by_id(module.query(spark, small))
    assert len(got) == 1000 and all(0 <= r["score"] <= 1 and r["predicted"] == int(r["score"] >= 0.3) for r in got.values())
    assert all(r["held_out"] == held(i, modulus, remainder) for i, r in got.items())
    out = [i for i in truth if held(i, modulus, remainder)]
    assert np.mean([got[i]["predicted"] == truth[i] for i in out]) >= least


@pytest.mark.parametrize("module", [toxicity, quality_classifier])
def test_classifiers_on_awkward_rows(spark, docs, labels, awkward, nothing, module):
    model = module.train(docs, labels)
    assert module.score(awkward, model).count() == 8 and module.score(nothing, model).count() == 0
    none = module.train(docs, labels.limit(0))
    assert {r["score"] for r in module.score(awkward, none).collect()} == {0.5}
    assert module.train(nothing, labels) is not None


def test_offending_sentences(spark):
    model = toxicity.Model(-6.0, {"idiot": 9.0})
    df = spark.createDataFrame([(1, "A fine day. You idiot! Good night."), (2, None)], "doc_id long, text string")
    assert [(r["doc_id"], r["place"], r["sentence"]) for r in toxicity.locate(df, model).collect()] == [(1, 1, " You idiot")]
    clean = 1 - 1 / (1 + math.exp(6))
    assert model.score("A. B") == pytest.approx(1 - clean**2)
    assert model.score("You idiot. B") == pytest.approx(1 - clean * (1 - 1 / (1 + math.exp(-3))))


def test_noisy_or_gradient_finds_the_word():
    names = ["bad", "good"]
    rng = np.random.default_rng(0)
    y = rng.integers(0, 2, 200)
    doc, sent, feat = [], [], []
    for d in range(200):
        for f in ([0, 1] if y[d] else [1]):
            doc.append(d)
            sent.append(len(doc) - 1)
            feat.append(f)
    model = toxicity.fit(y, np.full(200, 3), np.array(doc), np.array(sent), np.array(feat), names)
    assert model.weights["bad"] > 4 and model.weights.get("good", 0) < 1
    assert model.score("so bad") > 0.9 > 0.1 > model.score("so good")


def test_discriminant_against_densities():
    rng = np.random.default_rng(1)
    x = np.vstack([rng.normal(0, 1, (60, 3)), rng.normal(1, 2, (80, 3))])
    y = np.repeat([0, 1], [60, 80])
    m = quality_classifier.discriminant(x, y, 0.2, 0.1)
    z = (x[:5] - m.centre) / m.scale

    def log_density(k):
        cov = np.linalg.inv(m.factors[k].T @ m.factors[k])
        d = z - m.means[k]
        return -0.5 * (np.einsum("ij,jk,ik->i", d, np.linalg.inv(cov), d) + np.linalg.slogdet(cov)[1])

    assert np.allclose(m.difference(x[:5]), log_density(1) - log_density(0))


def test_keep_returns_own_columns(docs, labels):
    out = quality_classifier.keep(docs, quality_classifier.train(docs, labels))
    assert out.columns == docs.columns and 800 < out.count() < 1000


def test_language_model(spark, small, docs):
    rows = docs.select("doc_id", "text").collect()
    c, ends = Counter(), 0
    for r in rows:
        if not held(r["doc_id"], 7, 2):
            c.update(r["text"].encode().lower().split())
            ends += 1
    n, v = sum(c.values()) + ends, len(c) + 1
    got = rows_by_id(class_lm.query(spark, small))
    base = model = 0.0
    for r in rows:
        ws, g = r["text"].encode().lower().split(), got[r["doc_id"]]
        want = sum(math.log10((c[w] + 1) / (n + v + 1)) for w in ws) + math.log10((ends + 1) / (n + v + 1))
        assert g["base_score"] == pytest.approx(want, abs=1e-6)
        assert (g["n_tokens"], g["n_known"], g["train_tokens"]) == (len(ws) + 1, sum(w in c for w in ws) + 1, n)
        if g["held_out"]:
            base, model = base + g["base_score"], model + g["score"]
    assert model > base  # the classes tell more than single words


def test_language_model_joins_its_tail(spark, docs, monkeypatch):
    """With no word sent to the workers, all are scored by the join, to the same result."""
    model, counts = class_lm.train(docs)
    a = {r["doc_id"]: (r["n_known"], round(r["base_score"], 6), round(r["score"], 6)) for r in class_lm.score(docs, model, counts).collect()}
    monkeypatch.setattr(class_lm, "HEAD_BYTES", 2)
    b = {r["doc_id"]: (r["n_known"], round(r["base_score"], 6), round(r["score"], 6)) for r in class_lm.score(docs, model, counts).collect()}
    assert a == b


def test_language_model_is_a_distribution(docs):
    """Of every class context, the probabilities of all words, the new one and the end add up to one."""
    model, counts = class_lm.train(docs.limit(60))
    words = counts.collect()
    n = np.array([r["n"] for r in words] + [model.n_ends])
    cls = np.array([r["cls"] for r in words] + [0])
    seen = model.emission(n, cls)
    for before in range(len(model.transition)):
        t = model.transition[before]
        total = (t[cls] * seen).sum()
        new = sum(t[c] * model.emission(np.array([0]), np.array([c]))[0] for c in range(1, len(t)) if model.class_tokens[c])
        assert total + new == pytest.approx(1, abs=2e-2)
    assert model.base(n).sum() + model.base(np.array([0]))[0] == pytest.approx(1)


def test_exchange_raises_the_likelihood():
    rng = np.random.default_rng(2)
    group = np.concatenate(([0], rng.integers(1, 4, 60)))
    n = rng.poisson(np.where((group[:, None] % 3 + 1) == group[None, :], 8, 0.2))
    f = lambda x: (x * np.log(np.maximum(x, 1))).sum()

    def likelihood(at):
        t = np.zeros((4, 4))
        np.add.at(t, (at[:, None].repeat(61, 1), at[None, :].repeat(61, 0)), n)
        return f(t) - f(t.sum(axis=0)) - f(t.sum(axis=1))

    at = class_lm.exchange(n, 4, 10)
    assert likelihood(at) >= likelihood(group) - 1e-6


def test_best_class_against_whole_likelihoods():
    """The class chosen is nearly the best by the likelihood of the whole table; gains leave out only that both sides of a word may meet in one cell."""
    rng, k = np.random.default_rng(5), 5
    table = rng.integers(20, 60, (k, k))
    f = lambda x: (x * np.log(np.maximum(x, 1))).sum()
    likelihood = lambda t: f(t) - f(t.sum(axis=0)) - f(t.sum(axis=1))
    start, ctx, n, own, want = [], [], [], [], []
    for _ in range(40):
        at = int(rng.integers(1, k))
        left, right = (np.where(np.arange(k) == at, 0, rng.integers(0, 4, k)) for _ in range(2))
        left[0] += max(0, right.sum() - left.sum())
        right[0] += max(0, left.sum() - right.sum())
        if not left.any():
            continue

        def moved(to, at=at, left=left, right=right):
            t = table.copy()
            t[:, at] -= left
            t[at] -= right
            t[:, to] += left
            t[to] += right
            return t

        start.append(len(ctx))
        beside = np.concatenate((left, right))
        ctx += np.flatnonzero(beside).tolist()
        n += beside[beside > 0].tolist()
        own.append(at)
        want.append(moved)
    got = class_lm.best_class(np.array(start), np.array(ctx), np.array(n), np.array(own), table)
    for to, at, moved in zip(got, own, want, strict=True):
        assert to > 0 and likelihood(moved(to)) >= max(likelihood(moved(c)) for c in range(1, k)) - 2
        assert likelihood(moved(to)) >= likelihood(table) - 2


def test_keys_stay_whole(monkeypatch):
    import pyarrow as pa

    monkeypatch.setattr(class_lm, "KEYED", 4)
    rows = [(k, c, k + c) for k in range(5) for c in range(k * 2 + 1)]
    batches = [pa.RecordBatch.from_pylist([dict(zip("kcn", r, strict=True)) for r in rows[i : i + 3]]) for i in range(0, len(rows), 3)]
    got = [(k, c, v) for keys, first, ctx, n in class_lm.whole_keys(iter(batches)) for i, k in enumerate(keys.to_pylist()) for c, v in list(zip(ctx, n, strict=True))[first[i] : [*first[1:], len(ctx)][i]]]
    assert got == rows
    seen = [k for keys, *_ in class_lm.whole_keys(iter(batches)) for k in keys.to_pylist()]
    assert seen == list(range(5)) and list(class_lm.whole_keys(iter([]))) == []


def test_language_model_on_awkward_rows(awkward, nothing):
    model, counts = class_lm.train(awkward)
    got = class_lm.score(awkward, model, counts).collect()
    assert len(got) == 8 and all(math.isfinite(r["score"]) and math.isfinite(r["base_score"]) for r in got)
    assert {r["n_tokens"] for r in got if r["doc_id"] in (1, 2, 3)} == {1}
    model, counts = class_lm.train(nothing)
    assert {r["n_known"] for r in class_lm.score(awkward, model, counts).collect()} == {0}


URLS = [
    (1, "https://Sub.Example.com/en/x?q=1"), (2, "http://www.example.com/en/"), (3, "http://a.net/es/1"), (4, "http://anet/es/1"), (5, "http://x.com"), (6, "http://x.com?/en/"),
    (7, None), (8, "no scheme"), (9, "http://b.org/login"), (10, "http://ads.b.org/p"), (10, "http://ads.b.org/p"), (None, "http://c.net/en/1#f"), (12, "http://d.net/fr/login"),
]


def test_urls(spark, nothing):
    pages = spark.createDataFrame(URLS, "page_id long, url string")
    got = [(r["page_id"], r["host"], r["path"], r["rule"], r["verdict"]) for r in url_filter.judge(pages).collect()]
    assert sorted(got, key=str) == sorted([
        (1, "sub.example.com", "/en/x", "example.com/en/", "block"), (2, "www.example.com", "/en/", "www.example.com/en/", "allow"), (3, "a.net", "/es/1", "net/es/", "block"),
        (4, "anet", "/es/1", None, "allow"), (5, "x.com", "", None, "allow"), (6, "x.com", "", None, "allow"), (7, "", "", None, "allow"), (8, "", "", None, "allow"),
        (9, "b.org", "/login", None, "block"), (10, "ads.b.org", "/p", None, "block"), (10, "ads.b.org", "/p", None, "block"), (None, "c.net", "/en/1", None, "allow"), (12, "d.net", "/fr/login", "net/fr/", "block"),
    ], key=str)
    one_by_one = url_filter.judge(pages, block=1)
    assert sorted(map(str, one_by_one.collect())) == sorted(map(str, url_filter.judge(pages).collect()))
    assert url_filter.judge(pages.limit(0)).count() == 0


def test_urls_match_sql(spark, small, same):
    same(url_filter.query(spark, small), small, url_filter.sql())


def test_rules_run_only_for_their_rarest_token():
    rule = url_filter.SiteRule("block", "example.com", "/en/")
    index = url_filter.Index([rule], {"com": 900, "example": 5, "en": 400})
    assert set(index.by_token) == {"example"}
    assert url_filter.SiteRule("block", "com", "/pre").literals == ["com"]


def pages_with_copies(spark):
    big, other = "<p>\r\n\r\nWARC/1.1\r\n" + "x" * 1200, "é" * 600
    rows = [(1, "http://a/1", big), (2, "http://a/2", big), (3, None, big), (4, "http://a/ 4\n", other), (5, "u", other), (6, "u", None), (7, "u", ""), (8, "u", "small"), (9, "u", "small"), (11, "u", "y" * 1000), (11, "u", "y" * 1000), (None, "u", big)]
    return spark.createDataFrame(rows, "page_id long, url string, html string"), rows


def test_warc(spark, tmp_path):
    import hashlib

    pages, rows = pages_with_copies(spark)
    path = warc.archive(pages, str(tmp_path / "warc"))
    found = warc.records(spark, path)
    assert found.count() == 3 * len(rows)
    got = warc.captures(found).collect()
    assert len(got) == len(rows) and all(r["request"] is not None and r["metadata"] is not None for r in got)
    firsts = {1: 3, 2: 3, 4: 5, None: 3}
    by = Counter()
    for r in got:
        page = r["metadata"]["fields"]["page-id"]
        page = int(page) if page else None
        html = next(h for i, _, h in rows if i == page) or ""
        assert r["response"]["kind"] == ("revisit" if page in firsts else "response")
        assert r["response"]["declared_digest"] == hashlib.sha1(html.encode()).hexdigest()
        if page in firsts:
            assert r["response"]["refers_to"] == f"urn:capture:{firsts[page]}"
        else:
            assert r["response"]["payload_bytes"] == len(html.encode())
        by[page] += 1
    assert by[11] == 2


def test_warc_matches_sql(spark, small, same):
    same(warc.query(spark, small), small, warc.sql())


def test_pipeline(spark, small, docs, labels):
    """Stage by stage against the operators' own decisions."""
    import hashlib

    import corpus_pipeline
    from graphcarve import _tokenizer_assets as p
    import tiktoken

    from graphcarve.llm import byte_bpe, mixing, simhash

    kept = docs
    for name, stage in corpus_pipeline.STAGES[:-1]:
        after = stage(spark, kept, small)
        assert after.columns == docs.columns, name
        kept = spark.createDataFrame(after.toPandas(), docs.schema)
        if name == "quality rules":
            passed = kept.toPandas()
    assert corpus_pipeline.ORACLE_SQL is None
    fps = {r.doc_id: simhash.fingerprint(r.text) for r in passed.itertuples()}
    mixed = kept.toPandas()
    assert len({fps[i] for i in set(mixed.doc_id)}) == len(set(mixed.doc_id))  # no two of one group
    assert all(mixed.groupby("doc_id").size() <= mixing.MOST_EPOCHS)
    enc = tiktoken.Encoding("own", pat_str=p.PATTERN, mergeable_ranks=byte_bpe.load_ranks(byte_bpe.default_vocabulary()), special_tokens={})
    want = Counter((r.doc_id, len(enc.encode_ordinary(r.text)), hashlib.sha256(r.text.encode()).hexdigest()) for r in mixed.itertuples())
    got = Counter((r["doc_id"], r["n_tokens"], r["decoded_sha256"]) for r in corpus_pipeline.run(spark, small).collect())
    assert got == want


def test_pipeline_rejects_poor_documents(spark, small, docs, labels):
    import corpus_pipeline

    good = corpus_pipeline.good_documents(spark, docs, small)
    sound = {r["doc_id"] for r in corpus_pipeline.sound_documents(spark, good, small).collect()}
    judged = rows_by_id(quality_rules.judge(docs))
    for r in labels.collect():
        if not r["quality"]:
            assert r["doc_id"] not in sound
        elif not judged[r["doc_id"]]["base_failed"]:
            assert r["doc_id"] in sound


def test_text_of_null_id():
    assert text_of(None).startswith("Ünï")
