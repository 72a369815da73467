"""More of the subpackage: second implementations over whole tables, former borders of size, names that clash, odd texts."""

import hashlib
import math
import random
import re
from collections import Counter, defaultdict
from itertools import combinations

import numpy as np
import pytest
from pyspark.sql import functions as F

from bagflow.llm import _shared, byte_bpe, chat_format, embedding_dedup, language_id, pii_surrogates, simhash_dedup, source_mixing, topk_search, url_rules
from tests.llm.test_llm import brute_components, docs, plain_fingerprint, plain_host_path, plain_rule, reference, vectors
from tests.oracle import assert_same

#: Names that operators use inside or for their results.
CLASH = """score lang_pred held_out mix_epoch mix_tokens mix_block mix_order n_entities id x sha own names spoken c0 c1 c2 c9 fp component node a b s e key n vector
part role links token tokens uses epoch block order whole range before rest doc place cut_order cut_block component_id label __text turns mask k class""".split()


def clashing(spark, rows):
    frame = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long")
    return frame.select("*", *[F.lit(f"own {c}").alias(c) for c in CLASH])


@pytest.mark.parametrize("stage", ["language_id", "simhash_dedup", "byte_bpe"])
def test_stages_send_texts_in_bounded_batches(spark, stage):
    """Of 20 MB in one task; before, they were one batch. No row is left out, and a session's own limit stays."""
    import corpus_pipeline

    def sizes(batches):
        for b in batches:
            yield b.from_arrays([[b.num_rows], [b.nbytes]], ["n", "size"])

    for limit, most in ((None, 5e6), ("1m", 1.3e6)):
        own = spark.newSession()
        if limit:
            own.conf.set(_shared.BATCH_BYTES, limit)
        few = docs(own, [(k, f"some words {k}", "en", "s") for k in range(3)])
        dict(corpus_pipeline.STAGES)[stage](own, few, "")
        long = own.range(0, 5000, 1, 1).select("id", F.repeat(F.lit("word "), 800).alias("text"))
        got = long.mapInArrow(_shared.given_back(sizes), "n long, size long").collect()
        assert sum(r.n for r in got) == 5000 and max(r.size for r in got) < most


def test_clashing_columns_pass_all_stages(spark):
    import corpus_pipeline

    rows = [(k, f"word{k} and some more of it {k} a{k}@b{k}.org Dr. Quimby", "en" if k % 2 else None, f"s{k % 3}", 5) for k in range(30)] + [(99, None, None, None, None), (3, "word3 and some more of it 3 a3@b3.org Dr. Quimby", "en", "s0", 5)]
    frame = clashing(spark, rows)
    columns = frame.columns
    for name, stage in corpus_pipeline.STAGES:
        frame = _shared.written(stage(spark, frame, ""), name)
        if name != "byte_bpe":
            assert frame.columns == columns
            assert frame.where(" or ".join(f"`{c}` <> 'own {c}' or `{c}` is null" for c in CLASH)).count() == 0
    assert frame.select("doc_id").distinct().count() == 30


def test_clashing_columns_pass_the_operators(spark):
    rows = clashing(spark, [(1, "a b", "en", "s", 1), (2, "a b", None, "s", 1)])
    assert {c: r for c, r in pii_surrogates.replaced(rows, "k").first().asDict().items() if c == "n_entities"} == {"n_entities": 0}
    taken, _ = source_mixing.mix(rows)
    assert sorted(taken.columns) == sorted(rows.columns) and taken.where("mix_tokens = 2 and mix_epoch = 1").count() == 2
    assert simhash_dedup.classify(rows).count() == 2 and language_id.predict(rows, language_id.fit(rows), keep=("doc_id",)).count() == 2
    own = [F.lit("own").alias(c) for c in CLASH if c not in ("id", "vector")]
    vecs = vectors(spark, [(1, [1.0, 0.0]), (2, [1.0, 0.0]), (3, [0.0, 1.0])])
    got = {tuple(r) for r in embedding_dedup.near_duplicates(vecs.select("*", *own, F.lit("own").alias("id"), F.lit("own").alias("vector"))).collect()}
    assert got == {(1, 1, 1), (2, 1, 1), (3, 0, 3)}
    two = vecs.select(F.col("vec_id").alias("id"), F.col("embedding").cast("array<double>").alias("vector"), *own)
    assert topk_search.search(two.where("id = 1"), two, 1).collect()[0].id == 2
    turns = spark.createDataFrame([(1, 0, "assistant", "hi")], "conv_id long, turn long, role string, text string").select("*", *[F.lit("own").alias(c) for c in CLASH if c != "role"])
    assert chat_format.digests(chat_format.formatted(turns)).first().loss_chars == 2
    pages = spark.createDataFrame([(1, "http://a.net/es/")], "page_id long, url string").select("*", *[F.lit("own").alias(c) for c in [*CLASH, "host", "path", "rule", "verdict", "listed"]])
    assert url_rules.judged(pages, spark.createDataFrame([(1, True)], "id long, bad boolean")).first().verdict == "block"


# ---- language identification, fitted and applied anew in plain Python

def plain_grams(text):
    letters = []
    for c in text:
        low = c.lower()
        letters.append(ord(low) if c.isalpha() and len(low) == 1 else ord(c) if c.isalpha() else 0)
    letters += [0, 0, 0]
    for k in range(len(letters)):
        mixed, held = 0, False
        for j in range(3):
            c = letters[k + j] if k + j < len(letters) else 0
            mixed = ((mixed ^ c) * 0x85EBCA6B + j + 1) & 0xFFFFFFFF
            held = held or c != 0
            if held:
                yield ((mixed ^ mixed >> 15) * 0x9E3779B1 & 0xFFFFFFFF) >> 16


@pytest.mark.parametrize("size", [1 << 19, 37])
def test_language_by_a_second_implementation(spark, sf, monkeypatch, size):
    monkeypatch.setattr(language_id, "SLICE", size)
    rows = [(r.doc_id, (r.text or "")[:400], r.lang) for r in _shared.table(spark, sf, "documents").where("doc_id < 150").collect()]
    frame = spark.createDataFrame(rows, "doc_id long, text string, lang string")
    counts = defaultdict(Counter)
    for _, text, lang in rows:
        if lang is not None:
            counts[lang].update(plain_grams(text))
    labels = sorted(counts)
    logs = {k: {"sum": sum(c.values()) + 0.5 * (1 << 16)} for k, c in counts.items()}
    got = {r.doc_id: r for r in language_id.predict(frame, language_id.fit(frame), keep=("doc_id",)).collect()}
    for i, text, _ in rows:
        grams = Counter(plain_grams(text))
        if not any(c.isalpha() for c in text):
            assert (got[i].lang_pred, got[i].score) == ("und", 0.0)
            continue
        total = [sum(n * math.log((counts[k][g] + 0.5) / logs[k]["sum"]) for g, n in grams.items()) for k in labels]
        best = max(range(len(labels)), key=lambda k: total[k])
        assert got[i].lang_pred == labels[best]
        assert got[i].score == pytest.approx(1 / sum(math.exp(t - total[best]) for t in total), abs=2e-3)


# ---- surrogates, held against a finder of the test's own over the whole table

OWN = {
    "email": r"[\w.%+-]+@[\w-]+(?:\.[\w-]+)*\.[a-zA-Z]{2,}", "phone": r"\+\d \(\d{3}\) \d{3}-\d{4}", "ip": r"(?<![\d.])(?:\d{1,3}\.){3}\d{1,3}(?!\d|\.\d)",
    "key": r"(?<![A-Za-z0-9])AKIA[A-Z0-9]{16}(?![A-Za-z0-9])", "secret": r"(?:token|password)\s?=\s?\"?[A-Za-z0-9+/_-]{8,}", "card": r"(?<![A-Za-z0-9])[2-6]\d{12,18}(?![A-Za-z0-9])",
}


def luhn(digits):
    return sum(sum(divmod(int(d) * (2 if k % 2 else 1), 10)) for k, d in enumerate(reversed(digits))) % 10 == 0


def test_surrogates_over_the_whole_table(spark, sf):
    sf = sf.replace("sf0.001", "sf0.01")
    texts = {r.doc_id: r.text for r in _shared.table(spark, sf, "documents").collect()}
    got = {r.doc_id: r for r in pii_surrogates.op1_pii_surrogates(spark, sf).collect()}
    finder = re.compile("|".join(f"(?P<{k}>{p})" for k, p in OWN.items()))
    drawn, seen = {}, set()
    for i, text in texts.items():
        found = [m for m in finder.finditer(text) if (m.lastgroup != "card" or luhn(m[0])) and (m.lastgroup != "ip" or all(int(x) < 256 for x in m[0].split(".")))]
        assert got[i].n_entities == len(found), i
        if not found:
            assert got[i].text == text
            continue
        edges = [0, *[x for m in found for x in m.span()], len(text)]
        gaps = [text[a:b] for a, b in zip(edges[::2], edges[1::2], strict=True)]
        shape = re.escape(gaps[0]) + "".join(f"({OWN[m.lastgroup]})" + re.escape(g) for m, g in zip(found, gaps[1:], strict=True))
        new = re.fullmatch(shape, got[i].text)
        assert new, i
        for m, s in zip(found, new.groups(), strict=True):
            kind, old = m.lastgroup, m[0]
            plain = lambda x, k=kind: re.sub(r"\D", "", x) if k in ("phone", "card") else x.split("=")[1].strip(' "') if k == "secret" else x.lower() if k == "email" else x
            if kind in ("phone", "card", "secret", "key"):
                assert [c.isdigit() for c in old] == [c.isdigit() for c in s] or kind in ("key", "secret") and len(old) == len(s)
            if kind == "card":
                assert luhn(s) and s[0] == old[0]
            if kind == "email":
                assert s.rsplit(".", 1)[1] == old.rsplit(".", 1)[1] and ".example." in "." + s.split("@")[1]
            assert drawn.setdefault((kind, plain(old)), plain(s)) == plain(s), "one entity, one surrogate"
            seen.add((kind, plain(old)))
    assert len(seen) > 50 and len({(k[0], v) for k, v in drawn.items()}) == len(drawn), "two entities, two surrogates"
    assert not {(k[0], v) for k, v in drawn.items()} & seen, "no surrogate is an entity of the corpus"


def test_names_by_context_and_shape(spark):
    rows = [
        "Dr. Olga O'Neil met Quimby. Olga left; O'Neil stayed, and OLGA too.", "Name: José García-Lopez, Mail Ann.Lee@Mail.example.org", "Señora Xenia de la Cruz, Frau Gerda von Stein",
        "card 4539578763621486, no card 9807915762804490 or 4539578763621487", "Mr. Иванов и Dr. Ольга Петрова", "clean words Of No Name at all",
    ]
    got = [r.text for r in pii_surrogates.replaced(spark.createDataFrame(list(enumerate(rows)), "doc_id long, text string"), "k").orderBy("doc_id").collect()]
    first = re.fullmatch(r"Dr\. (\w+) (\w'\w+) met Quimby\. (\w+) left; (\w'\w+) stayed, and (\w+) too\.", got[0])
    assert first[1] == first[3] != "Olga" and first[2] == first[4] != "O'Neil" and first[5] == first[1].upper()
    assert not re.search("García|Lopez|Ann|Lee|José", got[1]) and re.search(r" [A-Z][a-z]{2}\.[A-Z][a-z]{2}@", got[1])
    assert re.fullmatch(r"Señora [A-Z]\w+ de la [A-Z]\w+, Frau [A-Z]\w+ von [A-Z]\w+", got[2]) and not re.search("Xenia|Cruz|Gerda|Stein", got[2])
    assert got[3].endswith("no card 9807915762804490 or 4539578763621487") and "4539578763621486" not in got[3]
    last = re.fullmatch(r"Mr\. (\w+в) и Dr\. (\w+) (\w+а)", got[4])
    assert last and last[1] != "Иванов" and last[3] != "Петрова" and got[5] == rows[5]


# ---- url rules: mining by enumeration, and urls in urls

def plain_tokens(url):
    host, path = plain_host_path(url)
    rest = url.split("://", 1)[1] if url and "://" in url else ""
    query = re.match(r"[^?#]*\?([^#]*)", rest)
    keys = [x.split("=")[0] for x in query[1].split("&")] if query else []
    return {"host:" + x for x in host.split(".") if x} | {"path:" + x for x in path.split("/") if x} | {"key:" + x for x in keys if x}


def plain_mining(urls, bad, least, confidence):
    n, n_bad = Counter(), Counter()
    for i, u in urls.items():
        verdict = plain_rule(*plain_host_path(u))[1]
        is_bad = verdict == "block" if verdict else bad.get(i)
        if is_bad is None:
            continue
        tokens = sorted(plain_tokens(u))
        for k in range(1, len(tokens) + 1):
            for some in combinations(tokens, k):
                n[some] += 1
                n_bad[some] += is_bad
    rules = {s for s in n if n_bad[s] >= least and n_bad[s] / n[s] >= confidence}
    rules = {s for s in rules if not any(set(r) < set(s) for r in rules)}
    out = {}
    for i, u in urls.items():
        fits = sorted((-n_bad[s] / n[s], len(s), " ".join(s)) for s in rules if set(s) <= plain_tokens(u))
        out[i] = fits[0][2] if fits else None
    return out


def test_mining_by_enumeration(spark, sf, duck):
    rng = random.Random(11)
    urls, bad = {}, {}
    for i in range(1500):
        host = ".".join([rng.choice(["win", "blog", "m", "shop"]), rng.choice(["farm", "news", "site"]), rng.choice(["org", "net", "com"])])
        path = "/".join(rng.choice(["es", "en", "free", "read", "x"]) for _ in range(rng.randrange(1, 3)))
        urls[i] = f"http://{host}/{path}" + rng.choice(["", "?ref=1&id=2", "?ref=", "#es"])
        if i % 4:
            t = plain_tokens(urls[i])
            bad[i] = ({"host:win", "path:free"} <= t) or ("key:ref" in t and "host:farm" in t) or rng.random() < 0.05
    urls |= {2000: "http://a.net#x://c/es/y", 2001: "http://a.net?u=http://b.com/en/x", 2002: None, 2003: "x", 2004: "http://", 2005: "HTTP://WIN.Farm.ORG/free?x", 2006: "a?b://c.net/es/#/fr/?q=1"}
    pages = spark.createDataFrame(list(urls.items()), "page_id long, url string")
    got = {r.id: r for r in url_rules.judged(pages, spark.createDataFrame(list(bad.items()), "id long, bad boolean")).collect()}
    want = plain_mining(urls, bad, url_rules.MIN_PAGES, url_rules.MIN_CONFIDENCE)
    assert len({w for w in want.values() if w}) > 3
    for i, u in urls.items():
        host, path = plain_host_path(u)
        rule, verdict = plain_rule(host, path)
        assert (got[i].host, got[i].path, got[i].rule, got[i].mined_rule) == (host, path, rule, want[i]), u
        assert got[i].verdict == (verdict or ("block" if want[i] else "allow"))


def test_url_query_equals_sql(spark, sf, duck):
    assert_same(url_rules.op3_url_rules(spark, sf), duck, url_rules.OP3_SQL)


def test_very_long_urls(spark):
    rows = [(k, "http://" + "h" * 50_000 + ".net/es/" + "p/" * 20_000 + "?" + "k=1&" * 20_000) for k in range(25)] + [(30, "x" * 100_000 + "://a.net/es/"), (31, "://")]
    pages = spark.createDataFrame(rows, "page_id long, url string")
    got = {r.id: r for r in url_rules.judged(pages, spark.createDataFrame([], "id long, bad boolean")).collect()}
    assert got[0].rule == got[30].rule == "net/es/" and got[0].mined_rule and got[31].host == ""


# ---- chat formatting

def test_chat_texts_may_hold_any_character(spark):
    private = "".join(chr(0xE000 + k) for k in range(6400))
    turns = [("user", private), ("assistant", private + "\ue0000\ue001 \ue0001\ue001"), ("user", "\ue000" * 50), ("assistant", "z" * 300_000)]
    out, spans = chat_format.rendered(chat_format.marked_turns, turns)
    assert [out[a:b] for _, _, a, b in spans] == [t for _, t in turns]
    rows = spark.createDataFrame([(1, k, r, t) for k, (r, t) in enumerate(turns)], "conv_id long, turn long, role string, text string")
    got = chat_format.digests(chat_format.formatted(rows)).first()
    assert got.loss_sha256 == hashlib.sha256((turns[1][1] + turns[3][1]).encode()).hexdigest()


def test_chat_rewrites_are_found_at_any_turn():
    reminds = lambda ts: ("!" if len(ts) == 101 else "") + chat_format.marked_turns(ts)  # noqa: E731  the final output doesn't show it
    turns = [("user", f"t{k}") for k in range(130)]
    with pytest.raises(chat_format.RewritesHistory) as why:
        chat_format.rendered(reminds, turns)
    assert why.value.args[0] == 100
    counts = lambda ts: "".join(f"{len(t)}:{t};" for _, t in ts)  # noqa: E731  what surrounds a text changes with it
    assert [b - a for _, _, a, b in chat_format.rendered(counts, turns[:10])[1]] == [0] * 10
    silent = lambda ts: "".join(f"[{r}]" for r, _ in ts)
    assert [b - a for _, _, a, b in chat_format.rendered(silent, turns[:3])[1]] == [0, 0, 0]


# ---- embeddings

def test_range_join_with_many_pivots(spark, monkeypatch):
    rng = np.random.default_rng(7)
    centres = rng.normal(size=(30, 12)) * 4
    m = (np.repeat(centres, 12, 0) + rng.normal(scale=0.7, size=(360, 12))).astype(np.float32)
    d = m.astype(float)
    n = np.linalg.norm(d, axis=1)
    close = (d @ d.T) / (n[:, None] * n[None]) >= 0.95
    np.fill_diagonal(close, False)
    want = brute_components([tuple(map(int, p)) for p in np.argwhere(close)], range(len(m)))
    assert close.sum() > 100
    frame = vectors(spark, [(k, v.tolist()) for k, v in enumerate(m)])
    monkeypatch.setattr(embedding_dedup, "PAIRS_A_ROW", 1e-9)  # comparisons are dear, so many cells are best
    for counts, size in ((embedding_dedup.PIVOTS, 4096), (embedding_dedup.PIVOTS, 5), ((1,), 100)):  # many cells, many cells in slices, one cell in slices
        found = embedding_dedup.classes(frame, "vec_id", "embedding")
        cells = len(embedding_dedup.pivots_of(found, 360, 0.3163, size, counts)[12][0])
        assert cells > 8 if len(counts) > 1 else cells == 1
        got = {r.id: (r.n_links, r.component) for r in embedding_dedup.near_duplicates(frame, slice_rows=size, counts=counts).collect()}
        assert got == {k: (int(close[k].sum()), want[k]) for k in range(len(m))}


def test_embedding_links_equal_sql(spark, sf, duck):
    links = """WITH v AS (SELECT vec_id, list_transform(embedding, lambda x: CAST(x AS DOUBLE)) AS e FROM embeddings)
    SELECT a.vec_id, count(*) FILTER (b.vec_id <> a.vec_id AND list_inner_product(a.e, b.e) / (sqrt(list_inner_product(a.e, a.e)) * sqrt(list_inner_product(b.e, b.e))) >= 0.95) AS n_links FROM v a, v b GROUP BY a.vec_id"""
    assert_same(embedding_dedup.op5_embedding_dedup(spark, sf).select("vec_id", "n_links"), duck, links)


# ---- mixing

def test_mixing_query_by_recomputed_budgets(spark, sf):
    sf = sf.replace("sf0.001", "sf0.1")
    rows = [(r.doc_id, r.source, len(re.findall(r"[^\x20\x09-\x0D]+", r.text or ""))) for r in _shared.table(spark, sf, "documents").select("doc_id", "source", "text").collect()]
    size = Counter()
    for _, s, n in rows:
        size[s] += n
    total, longest = sum(size.values()), max(n for _, _, n in rows)
    most = lambda a: max(total * size[s] ** a / sum(x**a for x in size.values()) / size[s] for s in size)
    assert most(0) > 1.05, "the limit binds"
    lo, hi = 0.0, 1.0
    for _ in range(60):
        mid = (lo + hi) / 2
        lo, hi = (lo, mid) if most(mid) <= 1.05 else (mid, hi)
    epochs = {s: total * size[s] ** hi / sum(x**hi for x in size.values()) / size[s] for s in size}
    got = source_mixing.op6_source_mixing(spark, sf).collect()
    used, uses, tokens = Counter(), Counter(), dict((i, n) for i, _, n in rows)
    places, blocks = defaultdict(dict), defaultdict(set)
    for r in got:
        used[r.source] += r.n_tokens
        uses[r.doc_id] += 1
        assert r.n_tokens == tokens[r.doc_id]
        assert places[r.source, r.epoch].setdefault(r.block, r.position) == r.position
        blocks[r.source].add(r.block)
    for s in size:
        assert abs(used[s] - epochs[s] * size[s]) <= longest + 1e-4 * size[s], s
        whole = math.floor(epochs[s])
        assert {uses[i] - whole for i, x, _ in rows if x == s} <= {0, 1}
    for (s, e), own in places.items():
        assert sorted(own.values()) == list(range(1, len(own) + 1)), "a permutation"
        assert e > math.floor(epochs[s]) or set(own) == blocks[s]
    twice = [(places[s, 1], places[s, 2]) for s in size if (s, 2) in places]
    assert twice and any(sorted(b, key=a.get) != sorted(b, key=b.get) for a, b in twice if len(b) > 1) or all(len(b) < 2 for _, b in twice)


def test_mixing_query_of_several_epochs(spark, sf):
    from bagflow.llm import registry

    got = registry.queries()["op6_source_mixing"](spark, sf).collect()
    rows = [(r.doc_id, r.source, len(re.findall(r"[^\x20\x09-\x0D]+", r.text or ""))) for r in _shared.table(spark, sf, "documents").select("doc_id", "source", "text").collect()]
    size, docs_of = Counter(), defaultdict(set)
    for i, s, n in rows:
        size[s] += n
        docs_of[s].add(i)
    total, longest = sum(size.values()), max(n for _, _, n in rows)
    epochs = lambda a: {s: 2.5 * total * x**a / sum(y**a for y in size.values()) / x for s, x in size.items()}
    lo, hi = 0.0, 1.0
    for _ in range(60):
        mid = (lo + hi) / 2
        lo, hi = (lo, mid) if max(epochs(mid).values()) <= 2.625 else (mid, hi)
    assert hi > 1e-3, "the limit binds"
    used, seen, places = Counter(), defaultdict(set), defaultdict(dict)
    for r in got:
        used[r.source] += r.n_tokens
        assert r.doc_id not in seen[r.source, r.epoch]
        seen[r.source, r.epoch].add(r.doc_id)
        assert places[r.source, r.epoch].setdefault(r.block, r.position) == r.position
    for s, e in epochs(hi).items():
        assert abs(used[s] - e * size[s]) <= longest + 1e-3 * size[s], s
        for k in range(1, math.floor(e) + 1):
            assert seen[s, k] == docs_of[s], "a whole epoch has every document"
        assert seen[s, math.floor(e) + 1] <= docs_of[s] and not seen[s, math.floor(e) + 2]
    for own in places.values():
        assert sorted(own.values()) == list(range(1, len(own) + 1)), "a permutation"
    assert sum(len(x) for x in seen.values()) > 2 * len(rows)
    assert any(places[s, 1] != places[s, 2] for s in size if len(places[s, 1]) > 1), "ordered anew in each epoch"


def test_mixing_spreads_and_counts_equal_rows(spark):
    rows = [(k % 7, "one two three", None, "hot") for k in range(3000)] + [(k, "w " * 5, None, "cold") for k in range(100)]
    frame = docs(spark, rows)
    taken, plan = source_mixing.mix(frame, repeat_limit=3.0, block_tokens=300)
    p = {r.source: r for r in plan.collect()}
    got = {r.source: r.t for r in taken.groupBy("source").agg(F.sum("mix_tokens").alias("t")).collect()}
    alike = math.ceil(3000 / 7) * 3  # rows alike go together
    assert 0 <= got["hot"] - p["hot"].epochs * 9000 <= alike and abs(got["cold"] - p["cold"].epochs * 500) <= 5
    order = source_mixing.positions(taken.select("source", F.col("mix_epoch").alias("epoch"), F.col("mix_block").alias("block"), F.col("mix_order").alias("order")))
    for r in order.groupBy("source", "epoch").agg(F.count("*").alias("n"), F.max("position").alias("m"), F.count_distinct("position").alias("d")).collect():
        assert r.n == r.m == r.d


# ---- byte pairs

def test_bpe_long_words():
    enc, rng = reference(), random.Random(4)
    codec = byte_bpe.Codec(*byte_bpe.public_vocabulary())
    words = ["a" * 30_000, "abcde" * 5000, "theing" * 4000, "=" * 7001, "日本" * 3000, "".join(rng.choice("abcdefghijklmnopqrstuvwxyz") for _ in range(40_000)), "".join(rng.choice("aXé日") for _ in range(9000))]
    words += ["".join(rng.choice("etaoinshr") for _ in range(n)) for n in range(250, 700, 13)]
    for w in words:
        assert codec.encode([w]) == [" ".join(map(str, enc.encode_ordinary(w)))]
    raws = [rng.randbytes(rng.randrange(257, 900)) if k % 2 else bytes(rng.choice(b"aab") for _ in range(rng.randrange(257, 900))) for k in range(60)]
    for raw in raws:  # windows against the whole, whatever the bytes
        assert list(codec.spliced(raw)) == [int(x) for x in codec.contracted([raw])[0].split()]


def test_bpe_many_long_words_in_bounded_memory(spark):
    rng = random.Random(9)
    text = " ".join("".join(rng.choice("etaoinshrdlu") for _ in range(250)) for _ in range(6000))
    got = byte_bpe.round_trip(spark.createDataFrame([(1, text)], "doc_id long, text string"), *byte_bpe.public_vocabulary(), keep=("doc_id",), with_ids=True).first()
    assert list(got.ids) == reference().encode_ordinary(text) and got.decoded_sha256 == hashlib.sha256(text.encode()).hexdigest()


# ---- fingerprints

def test_simhash_of_very_long_texts(spark):
    rng = random.Random(2)
    text = " ".join(f"w{rng.randrange(300)}" for _ in range(140_000))
    got = simhash_dedup.classify(spark.createDataFrame([(1, text), (2, text + " end")], "doc_id long, text string")).collect()
    assert {r.id: r.fp % 2**64 for r in got} == {1: plain_fingerprint(text, 3), 2: plain_fingerprint(text + " end", 3)}
    assert {r.component for r in got} == {1}
