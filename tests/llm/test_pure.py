"""Brute-force and round-trip tests of the kernels, without Spark."""

import gzip
import io
import random
import re
import zlib

import numpy as np
import pyarrow.parquet as pq
from dupforge import _tokenizer_assets
import pytest
import tiktoken

from dupforge.llm import bpe, decontam, hamming, htmlcut, licenses, neardup, pii, quality, warc

random.seed(4)


@pytest.fixture(scope="module")
def vocabulary():
    return bpe.Vocabulary(bpe.load_ranks(_tokenizer_assets.path("byte_bpe_multi_50k.tiktoken")))


def test_bpe_equals_reference(vocabulary):
    ref = tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=vocabulary.ranks, special_tokens={})
    codec = bpe.Codec(vocabulary, _tokenizer_assets.PATTERN)
    texts = ["", " ", "a" * 700, "=-+" * 300, "😀👩‍👩‍👧" * 9, "日本語のテキスト", "\x00\x1c\x85", "I'll we'd DON'T", " \n\n\t x"]
    texts += ["".join(random.choice("abcdé ßn's\n\t01.,中") for _ in range(random.randint(0, 90))) for _ in range(300)]
    for t in texts:
        ids = codec.encode(t)
        assert ids == ref.encode_ordinary(t)
        assert codec.decode(ids) == t.encode()
    assert codec.encode(None) == []


def test_bpe_appends_and_edits(vocabulary):
    for _ in range(40):
        data = bytes(random.choice(b"abcdeing th") for _ in range(80))
        cut = random.randint(0, 80)
        e = bpe.PrefixEncoder(vocabulary, data[:cut]).append(data[cut:])
        assert e.tokens() == bpe.PrefixEncoder(vocabulary, data).tokens()
        a, new = random.randint(0, 70), bytes(random.choice(b"xyz ing") for _ in range(5))
        e.replace(a, a + 7, new)
        assert e.tokens() == bpe.PrefixEncoder(vocabulary, data[:a] + new + data[a + 7 :]).tokens()
    long = bpe.PrefixEncoder(vocabulary, b"the thing is " * 400)
    assert long.replace(10, 11, b"q") < 600  # only the neighbourhood is encoded again
    for n in (1, 5, 17):
        assert bpe.PrefixEncoder(vocabulary, b"internationalisation").cut(n).tokens() == bpe.PrefixEncoder(vocabulary, b"internationalisation"[:n]).tokens()


def _brute_hits(docs, items, window=13):
    word = re.compile("[^\x00-\x2f\x3a-\x60\x7b-\x7f]+")

    def words(t):
        return word.findall("".join(c.lower() if "A" <= c <= "Z" else c for c in t)) if t else []

    grams = {}
    for name, t in items:
        w = words(t)
        k = min(window, len(w))
        for i in range(len(w) - k + 1 if w else 0):
            grams.setdefault(tuple(w[i : i + k]), set()).add(name)
    out = []
    for t in docs:
        w, hit, found = words(t), set(), set()
        for k in {len(g) for g in grams}:
            for i in range(len(w) - k + 1):
                if tuple(w[i : i + k]) in grams:
                    hit |= set(range(i, i + k))
                    found |= grams[tuple(w[i : i + k])]
        out.append((len(w), len(hit), sorted(found)))
    return out


@pytest.mark.parametrize("window", [3, 13])
def test_suffix_search_equals_brute_force(window):
    pool = ["a", "b", "c", "D", "é", "x1"]
    items = [(str(i), " ".join(random.choice(pool) for _ in range(random.randint(0, 20)))) for i in range(12)] + [("n", None)]
    docs = [" ".join(random.choice(pool) for _ in range(random.randint(0, 60))) for _ in range(40)] + [None, "", items[3][1], "a. b, C"]
    test = decontam.TestSet.build(items, window)
    h = decontam.scan_shard(docs, test)
    mine = [(int(h.n_words[i]), sum(b - a for a, b in h.spans.get(i, [])), sorted(h.items.get(i, ()))) for i in range(len(docs))]
    assert mine == _brute_hits(docs, items, window)


def test_longest_match():
    test = decontam.TestSet.build([("i", "one two three four five six seven")], 13)
    h = decontam.scan_shard(["zero one two three four five nine", "two three"], test)
    assert h.longest.tolist() == [5, 0]
    assert decontam.scan_shard([], test).spans == {}
    assert decontam.scan_shard(["a b"], decontam.TestSet.build([], 13)).n_words.tolist() == [2]


def test_suffix_array_is_sorted():
    seq = np.array([random.randint(1, 3) for _ in range(300)])
    order = decontam.suffix_array(seq, np.arange(300), 20)
    keys = [tuple([*seq[p : p + 20], *[0] * 20][:20]) for p in order]
    assert keys == sorted(keys)


def _plain_spans(t):
    found = [(m.start(), m.end(), 0) for m in re.finditer(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", t)]
    found += [(m.start(), m.end(), 1) for m in re.finditer(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", t) if all(int(x) <= 255 for x in m.group().split("."))]
    for m in re.finditer(r"[0-9]([\x20-]?[0-9])+", t):
        d = re.sub("[^0-9]", "", m.group())
        if 14 <= len(d) <= 19 and pii.luhn(d):
            found.append((m.start(), m.end(), 2))
    for m in re.finditer(r"\+[0-9][\x20().0-9-]+[0-9]", t):
        if 10 <= len(re.sub("[^0-9]", "", m.group())) <= 15:
            found.append((m.start(), m.end(), 3))
    return [(a, b, pii.KINDS[k]) for a, b, k in sorted(found, key=lambda x: (x[0], x[2]))]


def test_base_spans_equal_patterns():
    pieces = ["a@b.c", "1.2.3.4", "@", ".", "-", "+1", "4111 1111 1111 1111", " ", "x", "9", "é", "(555) ", "a.b", "%", "00256", "12345678901234", "0", "\n"]
    for _ in range(8000):
        t = "".join(random.choice(pieces) for _ in range(random.randint(0, 14)))
        assert pii.base_spans(t) == _plain_spans(t)
    assert pii.base_spans(None) == pii.base_spans("") == []
    assert pii.base_spans("9" * 100_000) == []


def test_sanitised_text():
    t = "mail a@b.co now, call +1 (406) 555-0113."
    spans = pii.base_spans(t)
    assert pii.sanitised(t, spans) == "mail [EMAIL] now, call [PHONE]."
    assert pii.sanitised(t, spans, "remove") == "mail  now, call ."


def test_shingle_hashes_count_like_sets():
    known = neardup.WordHashes()
    for t in (None, "", "  ", "a", "A b", "a b c d", "a b c d a b c d e", "x " * 50, "é É ß"):
        assert len(neardup.shingle_hashes(neardup.words_of(t), 4, known)) == len(neardup.shingle_set(t, 4))


def test_bayesian_bounds_keep_similar_pairs():
    spec = neardup.NearDupSpec()
    bounds = neardup.least_matches(spec)
    assert bounds == sorted(bounds) and bounds[-1][0] == 128
    rng = np.random.default_rng(1)
    agree = rng.random((20_000, 128)) < 0.9  # J = 0.8
    assert all((agree[:, :n].sum(axis=1) >= m).mean() > 0.9999 for n, m in bounds)
    unlike = rng.random((2_000, 128)) < 0.6  # J = 0.2
    assert (unlike.sum(axis=1) >= bounds[-1][1]).mean() < 0.01


def test_block_join_finds_every_component():
    sets = [set(random.sample(range(12), 8)) for _ in range(60)]
    flat = np.array([x for s in sets for x in sorted(s)], np.int64)
    links = neardup._joining(list(range(60)), list(range(60)), flat, np.array([len(s) for s in sets]), 4, 5).to_pylist()
    top = list(range(60))

    def find(x, t):
        while t[x] != x:
            x = t[x]
        return x

    for a in range(60):
        for b in range(a):
            both = len(sets[a] & sets[b])
            if 5 * both >= 4 * len(sets[a] | sets[b]):
                top[max(find(a, top), find(b, top))] = min(find(a, top), find(b, top))
    mine = list(range(60))
    for e in links:
        mine[max(find(e["a"], mine), find(e["b"], mine))] = min(find(e["a"], mine), find(e["b"], mine))
    assert [find(x, top) for x in range(60)] == [find(x, mine) for x in range(60)]
    assert len(links) < 60


def test_hamming_index_is_exact():
    rng = np.random.default_rng(2)
    codes = np.unique(rng.integers(0, 1 << 63, 400, dtype=np.uint64) & np.uint64(0xFFFF00FF00FF0FFF))
    index = hamming.SegmentIndex(codes, 4)
    for q in rng.integers(0, 1 << 63, 20, dtype=np.uint64):
        places = index.nearest(q, lambda p: len(p) - 10)
        d = np.sort(np.bitwise_count(codes ^ q))
        assert sorted(np.bitwise_count(codes[places] ^ q))[:10] == d[:10].tolist()


def _cheapest(costs, edges):
    best, n = None, len(costs)
    for mask in range(1 << n):
        on = [mask >> i & 1 for i in range(n)]
        c = sum(max(0, x) for x, o in zip(costs, on, strict=True) if not o) + sum(max(0, -x) for x, o in zip(costs, on, strict=True) if o) + sum(w for a, b, w in edges if on[a] != on[b])
        best = c if best is None else min(best, c)
    return best


def test_min_cut_is_cheapest():
    for _ in range(60):
        n = random.randint(2, 8)
        costs = [random.uniform(-3, 3) for _ in range(n)]
        edges = [(i, j, random.uniform(0, 2)) for i in range(n) for j in range(i + 1, n) if random.random() < 0.5]
        on = htmlcut.min_cut(costs, edges)
        c = sum(max(0, x) for x, o in zip(costs, on, strict=True) if not o) + sum(max(0, -x) for x, o in zip(costs, on, strict=True) if o) + sum(w for a, b, w in edges if on[a] != on[b])
        assert abs(c - _cheapest(costs, edges)) < 1e-6


PAGE = """<html><body><header><a href=/>Home</a><h1>Site</h1></header><div class="cookie-notice">We use cookies.</div><nav>menu <ul><li>One<li>Two</ul></nav>
<main><article><header><h1>Title &amp; more</h1></header><p>First   para with <a href=x>a link</a> inside.<p>Second para.</p><div class="ad">Buy now</div><ul><li>Item one</li></ul>
<pre> x  y </pre></article><section id="comments"><p>I liked this article a lot, thank you for writing it all down here.</p></section></main>
<aside class=sidebar><p>Related stuff that is long and should not be in the result.</p></aside><form><label>Name</label></form><footer>(c) me</footer><script>var x="<p>no</p>"</script></body></html>"""


def test_main_text():
    assert htmlcut.main_text(PAGE) == "Title & more\nFirst para with a link inside.\nSecond para.\nItem one\nx y"
    assert htmlcut.main_text(None) == htmlcut.main_text("") == htmlcut.main_text("<p></p>") == ""
    assert htmlcut.main_text("<p>a < b and c &lt; d, as everybody knows.") == "a < b and c < d, as everybody knows."
    long = "This is a long paragraph of running text, the kind of which articles are made, with commas and a full stop."
    page = f"<article><p>{long}<p>{long}<p class=ad>{long} Buy.</p><p>{long}<p>No.</article><p>Outside, {long}"
    assert htmlcut.main_text(page) == "\n".join([long, long, long, "No."])
    for hard in ("<" * 50_000, "<p>" * 20_000 + "x", "<a href='" * 9_000, "<div>" * 20_000 + "</p>" * 20_000, "<!--" * 20_000):
        assert isinstance(htmlcut.main_text(hard), str)


def test_warc_members_round_trip(tmp_path):
    spec = warc.WarcSpec()
    payloads = ["", "x" * 150, "é\r\n\r\nWARC/1.0\r\n" * 9, "y" * 100_000]
    records = [warc.build_record(i, "http://a/\nb", p.encode(), "d", None, spec) for i, p in enumerate(payloads)] + [warc.build_record(9, None, b"x" * 150, "d", 1, spec)]
    source, target = f"file://{tmp_path}/m.warc.gz", f"file://{tmp_path}/n/m.warc.gz"
    assert warc.write_monolithic(source, iter(records), 1) == 5
    raw = (tmp_path / "m.warc.gz").read_bytes()
    assert zlib.decompressobj(31).decompress(raw) == b"".join(records)  # one member
    rows = warc.normalise(source, target, 6)
    data = (tmp_path / "n/m.warc.gz").read_bytes()
    assert gzip.decompress(data) == b"".join(records)
    for (offset, length, _, _), record in zip(rows, records, strict=True):
        assert gzip.GzipFile(fileobj=io.BytesIO(data[offset : offset + length])).read() == record
    back = list(warc.read_at(target, [(a, n) for a, n, _, _ in rows]))
    assert [r.payload.decode() for r in back] == [*payloads, ""] and back[-1].headers["warc-type"] == "revisit"
    with pytest.raises(ValueError):
        list(warc.parse_records(iter([records[1][:-20]])))


def test_embedded_elements_end_nothing():
    """Drawings, formulae, media and lists of choices, closed or not, leave the text after them alone."""
    first, last = "The first paragraph of this article is long enough to count.", "And so is the last paragraph, which stands behind the element."
    for mid in ("<svg viewBox='0 0 1 1'/>", "<math/>", "<object data=a>", "<video src=v>", "<canvas>", "<audio>", "<select><option>One<option>Two", "<svg><path d='M0'/>", "<svg><style/><script href='x'/><title/></svg>", "<video src=v></video>", "<object data=a></object>", "<svg><title>icon</title></svg>"):
        page = f"<body><article><p>{first}</p>{mid}<p>{last}</p></article><footer><svg></svg><video></video><select></select></footer></body>"
        assert htmlcut.main_text(page) == f"{first}\n{last}", mid
    assert htmlcut.main_text(f"<article><p>{first} Here <math><mi>x</mi><mo>=</mo><mn>2</mn></math> holds.</p></article>") == f"{first} Here x=2 holds."
    assert "Your browser" not in htmlcut.main_text(f"<article><p>{first}</p><video>Your browser has no video.</video><p>{last}</p></article>")


def test_dice_bounds():
    for n in range(1, 60):
        low, high = licenses.size_bounds(n, licenses.THRESHOLD)
        for m in range(1, 80):
            assert (2 * min(n, m) / (n + m) >= 0.9 - 1e-12) == (low <= m <= high)


def test_preferences_separate():
    rng = np.random.default_rng(3)
    x = rng.normal(size=(600, len(quality.FEATURES)))
    y = (x[:, 2] + 0.5 * x[:, 5] > -0.8).astype(int)
    model = quality.fit(x, y, quality.QualitySpec(pairs=20_000))
    assert ((model.score(x) >= 0.3) == (y == 1)).mean() > 0.97
    assert set(quality.fit(x, np.ones(600), quality.QualitySpec()).score(x).round(6)) == {0.3}
    assert quality.features(None) == quality.features("") == quality.features(" \n ") == [0.0] * len(quality.FEATURES)


def test_cut_turns_what_looks_alone_would_say(small_dir):
    """On the given pages the edges turn labels; with all marks taken away they still do no harm."""
    pages = pq.read_table(f"{small_dir}/pages.parquet", columns=["html"]).column(0).to_pylist()
    turned, blocks = map(sum, zip(*map(htmlcut.flipped_by_edges, pages), strict=True))
    assert 0.02 < turned / blocks < 0.5
    by_cut = by_sign = n = 0
    for page in filter(None, pages):
        bare = re.sub(r"</?(?:article|nav|footer|header|aside|main)\b[^>]*>", "<div>", re.sub(r' (?:class|id|role)="[^"]*"', "", page))
        (marked, has_main), (plain, _) = htmlcut.read_blocks(page), htmlcut.read_blocks(bare)
        if [b.text for b in marked] == [b.text for b in plain]:
            for b, truth, got in zip(plain, htmlcut.label_blocks(marked, has_main), htmlcut.label_blocks(plain, False), strict=True):
                n, by_cut, by_sign = n + 1, by_cut + (got == truth), by_sign + ((htmlcut.content_cost(b, htmlcut.CutSpec()) > 0) == truth)
    assert n > 100 and by_cut >= by_sign


def test_marked_elements_within_a_line():
    page = '<article><p>Text <span class="ad">Buy now</span> more <b>words</b></p><p>A <i style="display:none">hid</i>B<span class="promo">x</span></p><p class="ad">Whole sentences may stand in adverts, too.</p></article>'
    assert htmlcut.main_text(page) == "Text more words\nA B"


def test_smoothness_decides_without_marks():
    """A short line between long paragraphs follows them; a row of links stays out."""
    prose = "<p>" + "Many words that make a whole and long sentence of an article. " * 4 + "</p>"
    page = f"<div>{prose}<p>Short</p>{prose}</div><div><div><div><ul>{'<li><a>one</a></li>' * 6}</ul></div></div></div>"
    blocks, has_main = htmlcut.read_blocks(page)
    short = next(b for b in blocks if b.text == "Short")
    spec = htmlcut.CutSpec(look=(0.0, -3.0, 0.4, 0.6, 0.8, -0.4))
    assert htmlcut.content_cost(short, spec) < 0 and "Short" in htmlcut.main_text(page, spec) and "one" not in htmlcut.main_text(page, spec)
