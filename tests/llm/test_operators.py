"""The operators on small tables with nulls, empty and long texts, repeated rows, extra columns, and empty tables."""

import hashlib
import math
import re
import zlib
from collections import Counter
from itertools import combinations

from dupforge import _tokenizer_assets
import pytest
import tiktoken
from pyspark.sql import functions as F

from dupforge.llm import bpe, decontam, hamming, htmlcut, licenses, neardup, pii, quality, queries, urlfilter, warc

WORDS = "alpha beta gamma delta epsilon zeta eta theta iota kappa lambda mu nu xi omicron pi rho sigma tau upsilon".split()


def _text(i, n=40):
    return " ".join(WORDS[(i * 7 + j * j * (i + 3)) % 20] + str((i * 31 + j) % 97) for j in range(n))


def _documents(spark, extra=()):
    base = _text(1, 60)
    near = [" ".join(w if k != 7 * i % 60 else f"new{i}" for k, w in enumerate(base.split())) for i in range(1, 14)]
    rows = [(0, base), *((i, t) for i, t in enumerate(near, 1)), (20, base.upper()), (21, base), (22, None), (23, ""), (24, "  \n "), (25, "one two"), (26, "one two"), (27, "one two three"), (28, _text(5, 6000)), (29, _text(9)), (29, _text(9)), (None, _text(9)), *extra]
    return spark.createDataFrame([(i, t, "en", "s", len(t or ""), i) for i, t in rows], "doc_id bigint, text string, lang string, source string, n_chars bigint, component_id bigint")


def _brute(rows, k):
    sets = [(i, neardup.shingle_set(t, k)) for i, t in rows]
    top = {i: i for i, _ in sets if i is not None}

    def find(x):
        while top[x] != x:
            x = top[x]
        return x

    for a, sa in sets:
        for b, sb in sets:
            if a is not None and b is not None and a < b and sa and sb and 5 * len(sa & sb) >= 4 * len(sa | sb):
                top[max(find(a), find(b))] = min(find(a), find(b))
    return sorted(((i, len(s), None if i is None else find(i), i is not None and find(i) == i) for i, s in sets), key=str)


@pytest.mark.parametrize("k", [4, 5])
def test_near_duplicates(spark, k):
    docs = _documents(spark)
    rows = [(r.doc_id, r.text) for r in docs.collect()]
    for spec in (neardup.NearDupSpec(shingle=k, small_bucket=2, block=4), neardup.NearDupSpec(shingle=k)):
        got = neardup.near_duplicates(docs, spec).collect()
        assert sorted(((r.doc_id, r.n_shingles, r.component_id, r.kept) for r in got), key=str) == _brute(rows, k)


def test_repeated_ids_with_different_texts(spark):
    a, b = _text(3, 60), _text(11, 60)
    near = b.rsplit(" ", 1)[0] + " other"
    docs = spark.createDataFrame([(1, a), (1, b), (2, near), (3, a), (5, a), (5, _text(17, 60)), (6, _text(17, 60) + " more"), (8, None), (7, b)], "doc_id bigint, text string")
    got = neardup.near_duplicates(docs, neardup.NearDupSpec(shingle=4)).collect()
    assert sorted(((r.doc_id, r.n_shingles, r.component_id, r.kept) for r in got), key=str) == _brute([(r.doc_id, r.text) for r in docs.collect()], 4)
    assert {r.doc_id: r.component_id for r in got} == {8: 8} | dict.fromkeys((1, 2, 3, 5, 6, 7), 1)


def test_large_open_buckets(spark):
    """Band buckets of many chains and strangers, where hubs alone would lose links."""
    def drift(seed, steps):
        words = _text(seed, 60).split()
        for i in range(steps):
            yield " ".join(words)
            for j in range(2):
                words[(7 * i + 29 * j) % 60] = f"d{seed}x{i}y{j}"

    texts = [t for seed in (1, 4, 9) for t in drift(seed, 25)]
    order = sorted(range(len(texts)), key=lambda i: (i * 37) % 75)
    docs = spark.createDataFrame([(i, texts[j]) for i, j in enumerate(order)], "doc_id bigint, text string")
    spec = neardup.NearDupSpec(shingle=4, rows=1, bands=64, small_bucket=1, block=16)
    got = neardup.near_duplicates(docs, spec).collect()
    assert sorted(((r.doc_id, r.n_shingles, r.component_id, r.kept) for r in got), key=str) == _brute([(r.doc_id, r.text) for r in docs.collect()], 4)


def test_near_duplicates_of_nothing(spark):
    assert neardup.near_duplicates(_documents(spark).limit(0)).collect() == []
    clash = neardup.without_near_duplicates(_documents(spark).withColumn("_gone", F.lit(1)).withColumn("rep", F.lit(1)).withColumn("a", F.lit(1)))
    assert "_gone" in clash.columns and clash.where("doc_id = 21").isEmpty()
    kept = neardup.without_near_duplicates(_documents(spark))
    assert kept.columns == _documents(spark).columns and kept.where("doc_id = 21").isEmpty() and not kept.where("doc_id is null").isEmpty()


def test_decontamination_in_blocks(spark):
    items = [(i, _text(i + 30, 20)) for i in range(6)] + [(90, None), (91, "short item"), (None, "nameless words here")]
    bench = spark.createDataFrame(items, "item_id bigint, text string")
    docs = _documents(spark, [(100, f"before {items[2][1]} after"), (101, "a short item"), (102, f"{_text(3, 900)} {items[1][1]}")])
    one = decontam.contamination(docs, bench).drop("longest_match")
    many = decontam.contamination(docs, bench, block_words=25, shard_chars=500).drop("longest_match")
    assert sorted(map(str, one.collect())) == sorted(map(str, many.collect()))
    got = {r.doc_id: r for r in one.collect()}
    assert got[100].contaminated and got[100].n_hit == 20 and got[100].items_sha256 == hashlib.sha256(b"2").hexdigest()
    assert got[101].contaminated and not got[102].contaminated and got[102].n_hit == 20 and got[22].n_words == 0 and not got[22].contaminated
    kept = decontam.without_contaminated(docs, bench)
    assert kept.columns == docs.columns and kept.count() == docs.count() - 2
    assert decontam.contamination(docs.limit(0), bench).collect() == [] and not any(r.contaminated for r in decontam.contamination(docs, bench.limit(0)).collect())


def _brute_terms(texts, spec=pii.PiiSpec()):
    """(entity, term) -> disclosure, counted in plain loops."""
    words = re.compile(r"[^\W_]+")
    entity_docs, n_t, n_e, both, seen = {}, Counter(), Counter(), Counter(), Counter()
    for t in texts:
        n_t.update({w.lower() for w in words.findall(t or "")})
        if base := pii.base_spans(t):
            entities, own = set(pii.entities_of(t, base)), {w.lower() for w in words.findall(pii.outside(t, base))}
            n_e.update(entities)
            both.update((e, w) for e in entities for w in own)
            if t not in entity_docs:
                entity_docs[t] = True
                seen.update((e, w) for e in entities for w in own)
    n = len(texts)
    found = {(e, w): math.log(n * c / (n_t[w] * n_e[e])) / math.log(n / n_e[e]) for (e, w), c in both.items() if seen[e, w] >= spec.min_docs and n_e[e] < n}
    return {k: round(v, 9) for k, v in found.items() if v >= spec.disclosure}


def test_personal_data(spark):
    leak = [(200 + i, f"note {i} codeword falcon {_text(i, 300)} ann@x.org then {_text(i + 50, 3)} end of Falcon") for i in range(6)]
    other = [(300 + i, f"other {i} {_text(i, 4)} bob{i}@y.org more {_text(i + 70, 4)}") for i in range(30)]
    docs = _documents(spark, [*leak, *other, (201, leak[1][1]), (400, "the falcon of another text"), (401, "+"), (402, f"{'w' * 400} codeword ann@x.org")])
    got = {r.doc_id: r for r in pii.find_personal_data(docs).collect()}
    assert got[200].n_email == 1 and got[22].spans == "" and got[22].base_sha256 == hashlib.sha256(b"").hexdigest()
    terms = {(r.entity, r.term): round(r.disclosure, 9) for r in pii.disclosing_terms(docs).collect()}
    assert terms == _brute_terms([r.text for r in docs.collect()])
    assert ("email:ann@x.org", "falcon") in terms and ("email group:x.org", "codeword") in terms
    assert not any(e.startswith("email:bob") for e, _ in terms)
    assert got[200].spans.count("term:") >= 3 and got[400].spans == ""
    clean = {r.doc_id: r for r in pii.sanitise(docs).collect()}
    assert "ann@x.org" not in clean[200].text and "alcon" not in clean[200].text and clean[200].n_chars == len(clean[200].text) and clean[22].text is None
    assert "codeword" not in clean[402].text and clean[400].text == "the falcon of another text"
    assert set(clean) == set(got) and pii.sanitise(docs).columns == docs.columns and pii.sanitise(docs).count() == docs.count()
    assert pii.find_personal_data(docs.limit(0)).collect() == [] and pii.sanitise(docs.limit(0)).collect() == []


def test_terms_of_the_given_documents(spark):
    """The whole query at sf0.1, where some terms disclose (at sf0.01 none does), against plain loops: every span outside of the patterns."""
    rows = spark.read.parquet("/root/testdata/sf0.1/documents.parquet").select("doc_id", "text").collect()
    want = _brute_terms([r.text for r in rows])
    assert len(want) >= 5
    spans = {r.doc_id: r.spans for r in queries.queries()["op6_pii_sanitise"](spark, "/root/testdata/sf0.1").collect()}
    for r in rows:
        base = pii.base_spans(r.text)
        bad = {w for e, w in want if e in pii.entities_of(r.text, base)} if base else set()
        places = {(m.start(), m.end()) for m in re.finditer(r"[^\W_]+", r.text or "") if m.group().lower() in bad and all(m.end() <= a or b <= m.start() for a, b, _ in base)}
        assert {tuple(map(int, x.split(":")[1:])) for x in spans[r.doc_id].split(",") if x.startswith("term:")} == places
    assert any("term:" in x for x in spans.values())


def test_tokens(spark):
    path, ranks = _tokenizer_assets.path("byte_bpe_multi_50k.tiktoken"), bpe.load_ranks(_tokenizer_assets.path("byte_bpe_multi_50k.tiktoken"))
    ref = tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})
    docs = _documents(spark)
    encoded = bpe.encode_documents(docs, path, _tokenizer_assets.PATTERN)
    want = sorted(((r.doc_id, ref.encode_ordinary(r.text or "")) for r in docs.collect()), key=str)
    assert sorted(((r.doc_id, list(r.tokens)) for r in encoded.collect()), key=str) == want
    texts = sorted(((r.doc_id, (r.text or "").encode()) for r in docs.collect()), key=str)
    assert sorted(((r.doc_id, bytes(r.bytes)) for r in bpe.decode_documents(encoded, path, _tokenizer_assets.PATTERN).collect()), key=str) == texts
    trip = {r.doc_id: r for r in bpe.round_trip(docs, path, _tokenizer_assets.PATTERN).collect()}
    assert trip[28].ids_sha256 == hashlib.sha256(",".join(map(str, dict(want)[28])).encode()).hexdigest()
    assert bpe.encode_documents(docs.limit(0), path, _tokenizer_assets.PATTERN).collect() == []


def test_quality_of_held_out_rows(spark):
    good = [(i, _text(i, 50) + ".") for i in range(120)]
    bad = [(500 + i, " ".join(f"{w}$$$" for w in _text(i, 50).split())) for i in range(60)]
    docs = spark.createDataFrame([*good, *bad, (None, None), (900, "")], "doc_id bigint, text string")
    labels = spark.createDataFrame([*((i, 1) for i, _ in good), *((i, 0) for i, _ in bad), (3, 1), (4, 0), (None, 1), (7, None)], "doc_id bigint, quality int")
    got = {r.doc_id: r for r in quality.score_documents(docs, labels).collect()}
    held = [i for i in got if i is not None and zlib.crc32(str(i).encode()) % 5 == 0]
    assert all(got[i].held_out == (i in held) for i in got)
    wrong = sum(got[i].predicted != (1 if i < 500 else 0) for i in held if i < 900)
    assert wrong <= len(held) // 10 and all(0 <= r.score <= 1 for r in got.values())
    kept = quality.keep_good(docs, labels)
    assert {r.doc_id for r in kept.collect()} == {i for i, r in got.items() if r.predicted} and kept.columns == docs.columns
    assert {(round(r.score, 6), r.predicted) for r in quality.score_documents(docs, labels.limit(0)).collect()} == {(0.3, 1)}
    assert quality.score_documents(docs.limit(0), labels).collect() == []


def test_archives(spark):
    pages = spark.createDataFrame([(1, "http://a", "x" * 200, 0), (2, None, "x" * 200, 0), (3, "u", "short", 0), (4, "u", "short", 0), (5, "u", None, 0), (1, "http://a", "x" * 200, 0), (None, "n", "x" * 200, 0), (6, "é", "é" * 60, 0)], "page_id bigint, url string, html string, digest int")
    got = warc.archive_round_trip(spark, pages)
    rows = sorted(((r.page_id, r.payload_bytes, r.record_type, r.refers_to) for r in got.collect()), key=str)
    assert rows == sorted([(1, 200, "response", None), (1, 200, "response", None), (2, 200, "revisit", 1), (3, 5, "response", None), (4, 5, "response", None), (5, 0, "response", None), (6, 120, "response", None), (None, 200, "revisit", 1)], key=str)
    digests = {r.page_id: r.payload_digest for r in got.collect()}
    assert digests[2] == hashlib.sha256(b"x" * 200).hexdigest() and digests[5] == hashlib.sha256(b"").hexdigest()
    assert warc.archive_round_trip(spark, pages.limit(0)).collect() == []


def test_licences(spark):
    texts = [(1, "Some words.\nReleased under the MIT License.\nmore"), (2, "released under the  MIT-license"), (3, "This work is licensed under the GNU General Public License, version 2."), (4, None), (5, ""), (6, "Released under a license."), (None, "Licensed under CC BY-NC 4.0."), (1, "Released under the MIT License."), (7, "a " * 5000)]
    docs = spark.createDataFrame([(i, t, "x") for i, t in texts], "doc_id bigint, text string, license string")
    got = {(r.doc_id, r.license): (r.dice, r.n_passages) for r in licenses.scan(spark, docs).collect()}
    assert got[(1, "MIT")] == (1.0, 2) and got[(2, "MIT")] == (1.0, 1) and got[(None, "CC-BY-NC-4.0")][0] == 1.0
    assert got[(3, "GPL-2.0")][0] == 1.0 and got[(3, "GPL-3.0")][0] > 0.9 and not any(i in (4, 5, 6, 7) for i, _ in got)

    def brute(text):
        words = licenses.normalised(text)
        own = set(licenses.bigrams_of(words))
        return {(n, round(2 * len(own & set(g)) / (len(own) + len(g)), 6)) for n, _, g in licenses.template_rows() if own and 2 * len(own & set(g)) / (len(own) + len(g)) >= 0.9}

    assert {(l, d) for (i, l), (d, _) in got.items() if i == 3} == brute(texts[2][1])
    assert licenses.scan(spark, docs.limit(0)).collect() == []



def test_licences_anywhere_in_a_text(spark):
    mit, apache = licenses.WHOLE["MIT"], licenses.WHOLE["Apache-2.0"]
    cut = mit.index("The above"), mit.index("THE SOFTWARE IS")
    pieces = [f"Copyright 2020 Foo\n\n{mit[:cut[0]]}\n\n{mit[cut[0]:cut[1]]}\n\n{mit[cut[1]:]}"]
    comment = "/*\n * " + apache.replace(", ", ",\n * ").replace("2.0 Unless", "2.0\n *\n * Unless") + "\n */\nint x;"
    inserted = licenses.TEMPLATES["BSD-3-Clause"][1].replace("modification", "any modification")
    texts = [
        *pieces,
        comment,
        "Copyright 2020 Foo. Released under the MIT License. Have fun.",
        f"words before {inserted} words after",
        "Released under the MIT License, and again: released under the MIT License!",
        "of the software and the software of this license " * 300,
        "the MIT License is what this was released under",
    ]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id bigint, text string")
    got = {(r.doc_id, r.license): (r.dice, r.n_passages) for r in licenses.scan(spark, docs).collect()}
    assert got[(0, "MIT")][0] == got[(1, "Apache-2.0")][0] == 1.0 and got[(2, "MIT")] == (1.0, 1) and got[(4, "MIT")] == (1.0, 2)
    assert 0.9 <= got[(3, "BSD-3-Clause")][0] < 1 and not any(i in (5, 6) for i, _ in got)

    def best(text, name):
        """Every window by brute force: the best of the template's size, else the best of any."""
        words, found = licenses.normalised(text), 0.0
        for license, _, grams in licenses.template_rows() + licenses.whole_rows():
            low, high = licenses.size_bounds(len(grams), licenses.THRESHOLD)
            seen = {m: max(2 * len(set(licenses.bigrams_of(words[i : i + m + 1])) & set(grams)) / (m + len(grams)) for i in range(len(words) - m)) for m in range(low, min(high, len(words) - 1) + 1)} if license == name else {}
            own = seen.get(len(grams), 0.0)
            found = max(found, own if own >= 0.9 else max(seen.values(), default=0.0))
        return round(found, 6) if found >= 0.9 else None

    for i, text in enumerate(texts):
        if i != 5:
            for name in ("MIT", "Apache-2.0", "BSD-3-Clause", "GPL-3.0"):
                assert best(text, name) == got.get((i, name), (None, 0))[0], (i, name)


URLS = ["http://Shop.Example.NET/en/1", "https://example.net/fr/x?q=1", "http://net/", "http://x.net", "http://a.example.com/de/2", "http://example.com/den", "http://b.org/fr/", "http://org/fr/1#t", None, "no scheme", "ftp://u@C.org:80/fr/a", ""]


def _rule(url):
    host = path = ""
    if url and "://" in url:
        rest = url.split("://", 1)[1]
        cut = next((i for i, c in enumerate(rest) if c in "/?#"), len(rest))
        host, tail = "".join(c.lower() if "A" <= c <= "Z" else c for c in rest[:cut]), rest[cut:]
        path = tail[: next((i for i, c in enumerate(tail) if c in "?#"), len(tail))]
    fits = [(h + p, v) for h, p, v in urlfilter.RULES if (host == h or host.endswith("." + h)) and path.startswith(p)]
    return (host, path, *max(fits, key=lambda x: len(x[0]), default=(None, None)))


def _tokens(url):
    out = {}
    tail = url.split("://", 1)[1] if "://" in url else None
    host, path, *_ = _rule(url)
    query = url.split("?", 1)[1].split("#", 1)[0] if "?" in url else ""
    for mark, cut, text in (("h:", r"[.:@-]", host), ("p:", r"[\W_]+", path if tail is not None else ""), ("q:", r"[\W_]+", query)):
        out |= {mark + ("#" if re.fullmatch("[0-9]+", w) else w): None for w in re.split(cut, text.lower()) if w}
    return frozenset(out)


def _brute_rules(labelled, spec=urlfilter.UrlFilterSpec()):
    """tokens -> (hits, frequency) of every kept rule, by counting all subsets."""
    rows = [(_tokens(u), bad, u) for u, bad in set(labelled) if u is not None and bad is not None]
    bad, extent = sum(b for _, b, _ in rows), {}
    for t, _, u in rows:
        for x in t:
            extent.setdefault(x, set()).add(u)
    groups = {}
    for x, urls in extent.items():
        groups.setdefault(frozenset(urls), []).append(x)
    first = {min(g) for g in groups.values()}
    least = max(spec.min_count, spec.min_support * len(rows))
    hits, freq = Counter(), Counter()
    for t, b, _ in rows:
        own = sorted(t & first)
        for m in range(1, len(own) + 1):
            for c in combinations(own, m):
                freq[c] += 1
                hits[c] += b
    found = {c: (hits[c], freq[c]) for c in hits if hits[c] >= least and hits[c] / freq[c] >= spec.min_confidence and hits[c] / freq[c] * len(rows) / bad >= spec.min_lift}
    return {c: v for c, v in found.items() if not any(set(d) < set(c) and w[0] / w[1] >= v[0] / v[1] for d, w in found.items())}


def test_url_rules_and_mining(spark):
    spam = [f"http://win-casino{i % 3}.example.org/p/{i}?long=template&of=many&words=in&a=query" for i in range(40)] + [f"http://casino.example.org/{w}" for w in ("a", "b", "c", "d")]
    fine = [f"http://site{i % 5}.example.org/p/{i}" for i in range(80)]
    urls = [*URLS, *spam, *fine]
    pages = spark.createDataFrame([(i, u, "x") for i, u in enumerate(urls)], "page_id bigint, url string, rule string")
    known = [(u, u in spam) for i, u in enumerate(urls) if u and i % 2] + [(urls[0], None), (None, True), (spam[1], True)]
    labels = spark.createDataFrame(known, "url string, bad boolean")
    got = {r.page_id: r for r in urlfilter.judge(pages, labels).collect()}
    for i, u in enumerate(urls):
        host, path, rule, verdict = _rule(u)
        assert (got[i].host, got[i].path, got[i].rule) == (host, path, rule) and (verdict is None or got[i].verdict == verdict)
    start = len(URLS)
    assert all(got[start + i].verdict == "block" for i in range(40)) and all(got[start + 44 + i].verdict == "allow" for i in range(80))
    n = len({(u, b) for u, b in known if b is not None and u is not None})
    mined = {tuple(r.tokens): (round(r.support * n), round(r.confidence, 9)) for r in urlfilter.mine_rules(labels.where("url is not null")).collect()}
    assert mined == {c: (h, round(h / f, 9)) for c, (h, f) in _brute_rules(known).items()}
    assert all(r.verdict in ("allow", "block") for r in urlfilter.judge(pages, labels.limit(0)).collect())
    assert urlfilter.judge(pages.limit(0), labels).collect() == [] and urlfilter.judge(pages.limit(0)).collect() == []


def test_url_filter_on_the_given_pages(spark):
    """The whole query against brute force; mined rules decide some verdicts, and hold on urls that they weren't mined from."""
    urls = {r.page_id: r.url for r in spark.read.parquet("/root/testdata/sf0.01/pages.parquet").collect()}
    label = {u: _rule(u)[3] == "block" for u in urls.values()}
    rules = _brute_rules([(u, label[u]) for u in urls.values()])
    want = {i: _rule(u)[3] or ("block" if any(set(c) <= _tokens(u) for c in rules) else "allow") for i, u in urls.items()}
    got = {r.page_id: r for r in queries.queries()["op3_url_filter"](spark, "/root/testdata/sf0.01").collect()}
    assert {i: r.verdict for i, r in got.items()} == want
    assert sum(r.rule is None and r.verdict == "block" for r in got.values()) >= 5
    held = [u for u in urls.values() if zlib.crc32(u.encode()) % 4 == 0]
    some = _brute_rules([(u, label[u]) for u in urls.values() if u not in held])
    named = [u for u in held if any(set(c) <= _tokens(u) for c in some)]
    right = sum(label[u] for u in named)
    assert right >= 0.7 * len(named) and right >= 0.8 * sum(label[u] for u in held)


def test_top_k(spark):
    rows = [(i, (i * 2_654_435_761 * 97) & ((1 << 63) - 1)) for i in range(150)] + [(200 + i, 7) for i in range(30)] + [(5, 5 * 2_654_435_761 * 97), (None, 3), (900, None)]
    vectors = spark.createDataFrame([(i, c, 0) for i, c in rows], "vec_id bigint, code bigint, distance int")
    queries = vectors.where("vec_id % 50 = 0")
    got = hamming.top_k(vectors, queries, hamming.SearchSpec(k=12, query_block=2)).collect()
    known = {i: c for i, c in rows if i is not None and c is not None}
    for q in (0, 50, 100, 200):
        want = sorted(((known[q] ^ c).bit_count(), i) for i, c in known.items() if i != q)[:12]
        assert [(r.distance, r.vec_id) for r in sorted(got, key=lambda r: r["rank"]) if r.query_id == q] == want
    assert hamming.top_k(vectors.limit(0), queries).collect() == []


def test_sign_codes(spark):
    v = spark.createDataFrame([(1, [1.0, -1.0, 0.0, 2.0]), (2, None)], "vec_id bigint, embedding array<float>")
    assert {r.vec_id: r.c for r in v.select("vec_id", hamming.sign_code().alias("c")).collect()} == {1: 9, 2: None}


def test_pages(spark):
    pages = spark.createDataFrame([(1, "u", "<article><h1>T</h1><p>Text of an article, long enough.</p></article><footer>f</footer>", 1), (2, None, None, 1), (3, "v", "", 1), (1, "u", "<p>Other &amp; text.</p>", 1)], "page_id bigint, url string, html string, n_chars int")
    got = sorted((r.page_id, r.text, r.n_chars) for r in htmlcut.extract_pages(pages, htmlcut.fit_looks(pages)).collect())
    assert got == [(1, "Other & text.", 13), (1, "T\nText of an article, long enough.", 34), (2, "", 0), (3, "", 0)]
    assert htmlcut.extract_pages(pages.limit(0)).collect() == [] and htmlcut.fit_looks(pages.limit(0)) == htmlcut.CutSpec()
