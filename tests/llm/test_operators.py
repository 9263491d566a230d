"""The ten operators on a small table with nulls, empty and long texts, repeated rows and clashing columns."""

import hashlib
import math
import random
import zlib
from collections import Counter, defaultdict

import numpy as np
import pytest
from tokenizers import Tokenizer

from polygram.llm import attention, html_text, lmscore, media, mixing, neardup, packing, quality, subword, tokenfile, urls, warc

PATH = subword.public_path("word_bpe_49k.json")
rng = random.Random(4)
WORDS = ["".join(rng.choice("aeioustrn") for _ in range(rng.randint(1, 8))) for _ in range(300)]
BASE = [rng.choice(WORDS) for _ in range(200)]
TEXTS = [
    None, "", "  \n\t ", "One", "one two", " ".join(BASE), " ".join(BASE), " ".join([*BASE[:-2], "x", "y"]), "Ünïcödé don't 3.14 naïve\u00a0gap <|endoftext|> end!! l'été. İstanbul \u0301x",
    "line a b\nline a b\n" * 40, " ".join(rng.choice(WORDS) for _ in range(9000)), "a\x1cb\x85c " * 30,
]


@pytest.fixture(scope="module")
def docs(spark):
    rows = [(i if i != 3 else None, t, None if i % 4 == 0 else f"s{i % 3}", i, f"dup{i}") for i, t in enumerate(TEXTS)]
    rows.append(rows[5])
    return spark.createDataFrame(rows, "doc_id long, text string, source string, size int, kept string")


def ids_of(texts):
    t = Tokenizer.from_file(PATH)
    return [e.ids for e in t.encode_batch([x or "" for x in texts], add_special_tokens=False)]


def crc(ids):
    return zlib.crc32(np.array(ids, "<u4").tobytes())


def rows(df):
    return df.collect()


def test_subword_equals_library():
    packed = subword.SubwordCache(PATH, limit=50).documents([(t or "").encode() for t in TEXTS])
    assert [np.frombuffer(p, "<u2").tolist() for p in packed] == ids_of(TEXTS)


def test_token_files(spark, docs, tmp_path):
    path = f"file://{tmp_path}/tokens"
    tokenfile.write_token_files(docs, PATH, 2, path)
    got = sorted((r.start, r.n_tokens, r.doc_id, r.ids_crc32) for r in rows(tokenfile.read_token_files(spark, path)))
    want = Counter((i if i != 3 else None, len(x) + 1, crc([*x, 2])) for i, x in [*enumerate(ids_of(TEXTS)), (5, ids_of(TEXTS)[5])])
    assert Counter((d, n, c) for _, n, d, c in got) == want
    assert [s for s, *_ in got] == [0, *np.cumsum([n for _, n, *_ in got])[:-1].tolist()]
    assert [d for _, _, d, _ in got] == sorted([d for _, _, d, _ in got], key=lambda d: (d is not None, d or 0))
    empty = f"file://{tmp_path}/empty"
    tokenfile.write_token_files(docs.limit(0), PATH, 2, empty)
    assert rows(tokenfile.read_token_files(spark, empty)) == []


def test_packing(spark, docs):
    pieces, sequences = defaultdict(list), defaultdict(list)
    for r in rows(packing.pack(docs.where("doc_id <> 5"), PATH)):
        pieces[r.doc_id].append(r)
        sequences[r.sequence_id].append(r)
    for i, x in enumerate(ids_of(TEXTS)):
        if i not in (3, 5):
            ids, at = [*x, 1], 0
            for r in sorted(pieces[i], key=lambda r: r.start):
                assert (r.start, r.ids_crc32, r.doc_tokens) == (at, crc(ids[at : at + r.length]), len(ids))
                at += r.length
            assert at == len(ids)
    assert sorted(sequences) == list(range(len(sequences)))
    for held in sequences.values():
        at = 0
        for r in sorted(held, key=lambda r: r.offset):
            assert r.offset == at
            at += r.length
        assert at <= 2048 and at & (at - 1) == 0
    assert len(rows(packing.pack(docs, PATH))) > len(rows(packing.pack(docs.limit(0), PATH))) == 0
    assert packing.piece_lengths(5000, 2048) == [(2048, 0), (2048, 0), (512, 2), (256, 3), (128, 4), (8, 8)]


def test_quality(docs):
    for r in rows(quality.judge(docs)):
        words = (TEXTS[r.doc_id if r.doc_id is not None else 3] or "").encode().split()
        grams = Counter(tuple(words[i : i + 3]) for i in range(len(words) - 2))
        held = {i + j for i in range(len(words) - 2) if grams[tuple(words[i : i + 3])] > 1 for j in range(3)}
        assert (r.n_words, r.n_repeat_words) == (len(words), len(held))
        assert r.base_failed == (len(words) < 50 or 2 * len(held) > len(words)) and r.kept == (not r.base_failed and not r.failed_rules)
    assert quality.keep_good(docs).columns == docs.columns


def test_mixing(docs):
    got = rows(mixing.mix(docs))
    assert len(got) == len(TEXTS) + 1
    taken, target = Counter(), {}
    for r in got:
        assert 0 <= r.times <= 2
        taken[r.source] += r["size"] * r.times
        target[r.source] = r.target
    assert all(v <= 2 * sum(r["size"] for r in got if r.source == s) + 1e-9 for s, v in target.items())
    largest = max(r["size"] for r in got)
    assert all(abs(taken[s] - target[s]) <= largest for s in target)
    assert sorted(map(repr, got)) == sorted(map(repr, rows(mixing.mix(docs.repartition(5)))))
    assert rows(mixing.mix(docs.limit(0))) == []


def brute_groups(texts, width, percent):
    sets = [frozenset(tuple(w[i : i + width]) for i in range(max(1, len(w) - width + 1))) if (w := (t or "").encode().lower().split()) else frozenset() for t in texts]
    at = list(range(len(texts)))

    def root(i):
        return i if at[i] == i else root(at[i])

    for i in range(len(texts)):
        for j in range(i):
            n = len(sets[i] & sets[j])
            if n and 100 * n >= percent * len(sets[i] | sets[j]):
                a, b = sorted((root(i), root(j)))
                at[b] = a
    return [root(i) for i in range(len(texts))], [len(s) for s in sets]


def test_near_duplicates(spark):
    draw = random.Random(8)
    texts = [None, "", " ", "one two", "one two", "solo"]
    for _ in range(12):
        base = [draw.choice(WORDS) for _ in range(draw.choice((30, 120, 400)))]
        for k in range(draw.randint(1, 9)):
            copy = list(base)
            for _ in range(k * draw.randint(0, 3)):
                copy[draw.randrange(len(copy))] = draw.choice(WORDS)
            texts.append(" ".join(copy))
    df = spark.createDataFrame([(i, t, "x") for i, t in enumerate(texts)], "doc_id long, text string, fp string")
    for width, percent in ((3, 85), (5, 80)):
        want, sizes = brute_groups(texts, width, percent)
        got = {r.doc_id: r for r in rows(neardup.near_duplicates(df, width, percent))}
        assert [got[i].component_id for i in range(len(texts))] == want
        assert [got[i].n_shingles for i in range(len(texts))] == sizes
        assert all(got[i].kept == (want[i] == i) for i in got)
    assert rows(neardup.near_duplicates(df.limit(0))) == []


def test_warc(spark, tmp_path):
    big = "<p>" + "x" * 200
    pages = [(5, "http://a/ b", big), (2, None, big), (9, "u", big), (1, "u", "small"), (3, "u", "small"), (None, "u", big), (4, "u", None), (2, None, big)]
    df = spark.createDataFrame([(*p, "z") for p in pages], "page_id long, url string, html string, digest string")
    index = warc.write_archives(df, f"file://{tmp_path}/w")
    got = sorted(((r.page_id, r.payload_bytes, r.payload_digest, r.record_type, r.refers_to) for r in rows(warc.read_records(index))), key=repr)
    want = []
    for i, _, h in pages:
        raw = (h or "").encode()
        again = len(raw) >= 100 and i != 2
        want.append((i, len(raw), hashlib.sha256(raw).hexdigest(), "revisit" if again else "response", 2 if again else None))
    assert got == sorted(want, key=repr)
    assert rows(warc.read_records(index.where("page_id = 9")))[0].refers_to == 2
    assert [(a, b, len(h)) for a, b, h in warc.spans([(0, 10), (10, 5), (200_000, 7)])] == [(0, 15, 2), (200_000, 200_007, 1)]


def test_media(spark, docs, tmp_path):
    manifest = media.write_archives(docs, f"file://{tmp_path}/m")
    got = Counter((r.doc_id, r.n_bytes, r.payload_bytes, r.payload_sha256, r.tail_crc32) for r in rows(media.media_features(media.read_media(spark, manifest))))
    small = spark.read.format("payload_archive").option("manifest", manifest).option("rangeBytes", 700).load()
    assert small.count() == len(TEXTS) + 1 and small.rdd.getNumPartitions() > 10
    assert media.plan_ranges([("a", 10), ("b", 3), ("c", 0)], 4) == [[("a", 0, 4)], [("a", 4, 8)], [("a", 8, 10), ("b", 0, 2)], [("b", 2, 3)]]
    assert len(media.plan_ranges([("a", 1000)], 1, 10)) == 10
    want = Counter()
    for i in [*range(len(TEXTS)), 5]:
        raw = (TEXTS[i] or "").encode()
        full = raw + bytes(max(64, -(-len(raw) // 64) * 64) - len(raw))
        want[None if i == 3 else i, len(raw), len(full), hashlib.sha256(full).hexdigest(), zlib.crc32(full[-64:])] += 1
    assert got == want
    assert media.from_png(media.to_png(b"abc")) == (b"abc" + bytes(61), 3)
    damaged = bytearray(media.to_png(b"abc" * 50))
    damaged[60] ^= 1
    with pytest.raises(ValueError):
        media.from_png(bytes(damaged))
    assert rows(media.read_media(spark, media.write_archives(docs.limit(0), f"file://{tmp_path}/none"))) == []


URLS = [
    ("http://WWW.Example.com/en/1?q", "www.example.com", "/en/1", "www.example.com/en/", "allow"), ("x://example.com/en/", "example.com", "/en/", "example.com/en/", "block"), ("http://a.net/es/#x", "a.net", "/es/", "net/es/", "block"),
    ("http://a.com", "a.com", "", None, None), (None, "", "", None, None), ("nothing", "", "", None, None), ("http://b.com/x", "b.com", "/x", "com/", "allow"),
]


def brute_split(run, words, total):
    """The cheapest of all splits of a run."""
    unknown, best = math.log(total + 1) + urls.UNKNOWN, {}
    for marks in range(1 << (len(run) - 1)):
        parts, at = [], 0
        for i in range(len(run)):
            if i == len(run) - 1 or marks >> i & 1:
                parts.append(run[at : i + 1])
                at = i + 1
        cost = sum(min(unknown + urls.MORE * (len(w) - 1), math.log((total + 1) / words[w]) if w in words else math.inf) for w in parts)
        best[round(cost, 9)] = parts
    return min(best)


def test_segmentation_is_the_best_of_all():
    draw = random.Random(6)
    for _ in range(40):
        words = {"".join(draw.choice("abc") for _ in range(draw.randint(2, 4))): draw.randint(1, 50) for _ in range(8)}
        total, run = sum(words.values()), "".join(draw.choice("abcd") for _ in range(draw.randint(1, 10)))
        found = urls.segment(run, words, total)
        unknown = math.log(total + 1) + urls.UNKNOWN
        cost = sum(min(unknown + urls.MORE * (len(w) - 1), math.log((total + 1) / words[w]) if w in words else math.inf) for w in found)
        assert "".join(found) == run and math.isclose(cost, brute_split(run, words, total), rel_tol=1e-9)


def test_urls(spark):
    draw = random.Random(7)
    vocabulary = ["river", "news", "win", "casino", "cheap", "averyveryverylongwordindeed", "blue"]
    extra = [f"http://{''.join(draw.sample(vocabulary[:2] + vocabulary[5:], 2))}{i}.com/news/{i}" for i in range(20)]
    extra += [f"http://{''.join(draw.sample(vocabulary[2:5], 2))}.a.net/{draw.choice(('es', 'fr'))}/win-{i}" for i in range(20)]
    extra += ["http://casinowin.org/x", "http://riverblue.org/news", "http://cheapaveryveryverylongwordindeed.org/", "http://x.org/1234/"]
    listed = [c[0] for c in URLS] + extra
    text = "<p>" + " ".join(w for i, w in enumerate(vocabulary) for _ in range(i + 2)) + "</p><script>rivernews casinowin</script>"
    df = spark.createDataFrame([(i, u, text if i == 0 else None, "r") for i, u in enumerate(listed)], "page_id long, url string, html string, rule string")
    got = {r.page_id: r for r in rows(urls.judge(df))}
    for i, (_, host, path, rule, verdict) in enumerate(URLS):
        assert (got[i].host, got[i].path, got[i].rule) == (host, path, rule) and verdict in (None, got[i].verdict)

    words = {w: i + 2 for i, w in enumerate(vocabulary)}

    def tokens(r):
        labels = r.host.split(".")
        found = [("h", x) for x in __import__("re").findall(r"[a-z0-9]+", ".".join(labels[:-1]) if len(labels) > 1 else r.host)]
        found += [("p", x) for x in __import__("re").findall(r"[a-z0-9]+", r.path.lower()) if not x.isdigit()]
        return [(k, w) for k, x in found for w in (urls.segment(x, words, sum(words.values())) if x.isalpha() else [x])]

    counts, classes = {"allow": Counter(), "block": Counter()}, Counter()
    for r in got.values():
        if r.rule:
            counts[r.verdict].update(tokens(r))
            classes[r.verdict] += 1
    features = set(counts["allow"]) | set(counts["block"])
    for r in got.values():
        odds = math.log((classes["block"] + 1) / (classes["allow"] + 1))
        for t in tokens(r):
            if t in features:
                odds += math.log((counts["block"][t] + 1) / (counts["block"].total() + len(features) + 1)) - math.log((counts["allow"][t] + 1) / (counts["allow"].total() + len(features) + 1))
        assert math.isclose(r.block_odds, odds, abs_tol=2e-6)
        assert r.rule or r.verdict == ("block" if r.block_odds > 0 else "allow")
    last = len(listed) - 4
    assert [got[last + i].verdict for i in range(2)] == ["block", "allow"]
    assert rows(urls.judge(df.limit(0))) == []
    assert all(r.verdict == "allow" for r in rows(urls.judge(df.where("url LIKE '%.org%'"))))


def test_html(spark):
    page = "<html><head><title>T</title><script>var a='<p>no</p>'</script></head><body><nav><p>menu</p></nav><div class='ad'>buy</div><article><h1>Head &amp; more</h1><p><b>one<br><p>two  &lt;x&gt;\n three</p><div class=comments><p>me too</p></div><form>f</form></article><footer>&copy; z</footer>"
    plain = "<div id=sidebar>s</div><div><p>just text</p></div><!-- x --><p class='cookie-notice'>ok?"
    df = spark.createDataFrame([(1, "http://h/1", page, 3), (2, "http://h/2", page, 3), (3, None, None, 3), (4, "http://h/4", "", 3), (5, "http://g/", plain, 3), (None, "http://g/", "a<b", 3)], "page_id long, url string, html string, n_chars int")
    got = {r.page_id: r.text for r in rows(html_text.extract(df))}
    assert got == {1: "Head & more\n\none\n\ntwo <x> three", 2: "Head & more\n\none\n\ntwo <x> three", 3: "", 4: "", 5: "just text", None: "a<b"}
    pages = [(i, "http://big/", f"<body><div class=top><p>always here</p></div><div class=story><p>story {i} is new</p><p>and {i * 7}</p></div></body>", 1) for i in range(20)]
    many = {r.page_id: r.text for r in rows(html_text.extract(spark.createDataFrame(pages, "page_id long, url string, html string, n int")))}
    assert many == {i: f"story {i} is new\n\nand {i * 7}" for i in range(20)}


def test_hints_do_not_lose_the_article():
    def text(page):
        return html_text.main_text(html_text.page_blocks(page)[0], set())

    story, ad = "<p>a story of some length</p>", "<div class=ad>buy</div>"
    for around in ("<body class='has-sidebar'>%s", "<html class=cookies><body>%s", "<article class='post no-comments'>%s</article>", "<main class='with-header'>%s</main>", "<div id=skip-target><article>%s</article></div>", "<form>%s</form>", "<body class='overflow-hidden'>%s", "<div class='has-sidebar'>%s</div>"):
        assert text(around % (story + ad)) == "a story of some length", around
    assert text(f"<article>{story}</article><div class=related><article>other</article></div>") == "a story of some length"
    assert text(f"<nav>{story}</nav><div>x</div>") == "x" and text(f"<div style='display:none'>{story}</div><p>x") == "x"


def host_pages():
    draw = random.Random(11)
    pages = []
    for i in range(12):
        menu = "".join(f"<li><a href=/{k}>{draw.choice(WORDS)}</a></li>" for k in range(draw.randint(2, 4)))
        parts = "".join(f"<p>{' '.join(draw.choice(WORDS) for _ in range(9))}</p>" for _ in range(draw.randint(1, 3)))
        pages.append(f"<body><div class=links><ul>{menu}</ul></div><div class=brand>our <b>house</b></div><div class=ad>{draw.choice(WORDS)} {i}</div><div class=story><h2>{i} is new</h2>{parts}</div><div class=end>all rights</div></body>")
    return pages


def test_tree_is_that_of_plain_entropies(spark):
    pages = host_pages()
    parsed = [html_text.page_blocks(p) for p in pages]
    got = {r.node: r for r in rows(html_text.node_statistics(html_text.tree_rows(spark.createDataFrame([("h", p) for p in [*pages, pages[0]]], "host string, html string"))))}
    styles, texts, parent, own = defaultdict(Counter), defaultdict(Counter), {}, defaultdict(lambda: [0, 0, 0])
    for blocks, shapes in parsed:
        held = defaultdict(list)
        for node, up, style in shapes:
            held[node].append(style)
            parent[node] = up
        for node, found in held.items():
            styles[node][tuple(sorted(found))] += 1
        for node, text in {(node, text) for node, _, text, _ in blocks}:
            texts[node][text] += 1
        main = html_text.by_roles(blocks)
        for (node, _, text, linked), good in zip(blocks, main, strict=True):
            own[node] = [a + b for a, b in zip(own[node], (len(text), linked, 0 if good else len(text)), strict=True)]
    assert set(got) == set(styles)

    def entropy(shares, m):
        return -sum(x / m * math.log(x / m) for x in shares) / math.log(m)

    presentation = {n: entropy(c.values(), c.total()) for n, c in styles.items()}
    content = {n: 1 - sum(math.log(x) for x in c.values()) / len(c) / math.log(styles[n].total()) for n, c in texts.items()}
    for n, r in got.items():
        assert (r.pages, r.styles, r.parent) == (styles[n].total(), len(styles[n]), parent[n])
        assert math.isclose(r.presentation, presentation[n], abs_tol=1e-9) and (r.content is None) == (n not in content) and math.isclose(r.content or 0, max(0, content.get(n, 0)), abs_tol=1e-9)
        assert n not in own or [r.letters, r.linked, r.against] == own[n]

    def branch(n):
        below = [branch(c) for c in parent if parent[c] == n]
        sums = [sum(x) for x in zip(own.get(n, [0, 0, 0]), *(b[1] for b in below), strict=True)]
        parts = [b[0] for b in below] + ([max(0, content[n])] if n in content else [])
        keep = html_text.DECAY ** len(styles[n])
        value = (1 - keep) * presentation[n] + keep * (sum(parts) / len(parts) if parts else 0)
        value *= (1 - html_text.LINK_LOSS * sums[1] / sums[0]) * (1 - sums[2] / sums[0]) if sums[0] else 1
        return value, sums, value < html_text.THRESHOLD and all(b[2] for b in below)

    importance, noisy, kept = html_text.judge_nodes(__import__("pandas").DataFrame([r.asDict() for r in got.values()]))
    for n in got:
        assert math.isclose(importance[n], branch(n)[0], abs_tol=1e-9) and (n in noisy) == branch(n)[2] != (n in kept)


def test_tree_decides(spark):
    pages = host_pages()
    df = spark.createDataFrame([(i, "http://h/", p) for i, p in enumerate(pages)], "page_id long, url string, html string")
    with_tree, alone = ({r.page_id: r.text for r in rows(html_text.extract(df, tree=t))} for t in (True, False))
    for i, page in enumerate(pages):
        texts = [text for node, _, text, _ in html_text.page_blocks(page)[0]]
        story = texts[texts.index(f"{i} is new") : -1]
        assert "our house" not in with_tree[i] and "all rights" not in with_tree[i] and with_tree[i].endswith("\n\n".join(story))
        assert "our house" in alone[i] and "all rights" in alone[i] and not any(c in with_tree[i].split("\n\n") for c in texts if c.endswith(f" {i}"))


def test_copies_are_not_decoration(spark):
    pages = [(i, "http://same/", "<div class=story><p>a copy</p></div>") for i in range(8)]
    pages += [(100 + i, "http://two/", f"<div class=story><h1>head</h1><p>text {i % 2}</p>{'<pre>only one</pre>' if i % 2 else ''}</div>") for i in range(40)]
    pages += [(200 + i, "http://ten/", f"<div class=top><p>always here</p></div><div class=story><p>story {i % 10}</p>{'<pre>part</pre>' if i % 10 == 3 else ''}</div>") for i in range(100)]
    got = {r.page_id: r.text for r in rows(html_text.extract(spark.createDataFrame(pages, "page_id long, url string, html string")))}
    assert all(got[i] == "a copy" for i in range(8))
    assert all(got[100 + i] == ("head\n\ntext 1\n\nonly one" if i % 2 else "head\n\ntext 0") for i in range(40))
    assert all(got[200 + i] == f"story {i % 10}" + ("\n\npart" if i % 10 == 3 else "") for i in range(100))


def small_model(n_ids=60, seed=0):
    g = np.random.default_rng(seed)
    counts = np.where(np.arange(n_ids) < n_ids - 7, g.integers(1, 50, n_ids), 0)
    texts = [g.integers(0, n_ids - 7, 90) for _ in range(6)]
    symbols = attention.Symbols(counts, texts)
    p = {k: v + g.standard_normal(v.shape) * 0.3 for k, v in attention.initial(symbols).items()}
    return g, symbols, p, texts


def test_attention_gradients():
    g, symbols, p, texts = small_model()
    x, y = (np.concatenate(c) for c in zip(*(attention.tiles(symbols.of[t], symbols.n) for t in texts), strict=True))
    _, grad = attention.gradients(p, x, y, symbols)
    for k in p:
        i = tuple(g.integers(0, n) for n in p[k].shape) if k != "E" else (int(x[0, attention.LEAD + 1]), 1)
        moved = {q: v.copy() for q, v in p.items()}
        moved[k][i] += 1e-4
        up = attention.gradients(moved, x, y, symbols)[0]
        moved[k][i] -= 2e-4
        assert abs((up - attention.gradients(moved, x, y, symbols)[0]) / 2e-4 - grad[k][i]) < 1e-5, k


def plain_chances(p, symbols, context):
    """Chances of all symbols after `context` (inputs in order, the last one asks), computed one number at a time."""
    heads, at = attention.HEADS, len(context) - 1
    h = [p["E"][s] for s in context]
    seen = []
    for head in range(heads):
        cut = slice(head * attention.HEAD, (head + 1) * attention.HEAD)
        q = (h[at] @ p["Wq"])[cut]
        weights = [math.exp(float(q @ (v @ p["Wk"])[cut]) / math.sqrt(attention.HEAD) + float(p["rel"][head][at - j])) for j, v in enumerate(h)]
        seen.append(sum(w / sum(weights) * (v @ p["Wv"])[cut] for w, v in zip(weights, h, strict=True)))
    z = h[at] + np.concatenate(seen) @ p["Wo"]
    u = z + np.maximum(z @ p["W1"] + p["b1"], 0) @ p["W2"] + p["b2"]
    of_class = [math.exp(float(u @ w + b)) for w, b in zip(p["Wc"], p["bc"], strict=True)]
    of_symbol = [math.exp(float(u @ w + b)) for w, b in zip(p["Wi"], p["bi"], strict=True)]
    group = [sum(v for v, k in zip(of_symbol, symbols.klass, strict=True) if k == j) for j in range(len(of_class))]
    return [of_class[k] / sum(of_class) * v / group[k] for v, k in zip(of_symbol, symbols.klass, strict=True)]


def test_scores_are_those_of_plain_attention_and_sum_to_one():
    _, symbols, p, texts = small_model()
    texts = [*texts, np.array([59]), np.array([3, 58, 59, 4])]
    got = attention.score(p, symbols, [symbols.of[t] for t in texts])
    assert sorted(np.concatenate([np.arange(symbols.first[i], symbols.first[i + 1]) for i in range(len(symbols.first) - 1)])) == list(range(symbols.n))
    for text, value in zip(texts, got, strict=True):
        want, s = 0.0, symbols.of[text]
        for i, symbol in enumerate(s):
            # A window starts LEAD symbols before the multiple of STRIDE at or below i; before the text there's only its start.
            start = max(0, i // attention.STRIDE * attention.STRIDE - attention.LEAD)
            before = [symbols.n, *s[:-1]]
            chances = plain_chances(p, symbols, before[start : i + 1])
            assert math.isclose(sum(chances), 1, rel_tol=1e-9)
            want += math.log10(chances[symbol]) + (math.log10(1 / 7) if symbol == symbols.shared else 0)
        assert math.isclose(want, value, rel_tol=1e-5)


def test_attention_matters_and_learning_helps():
    g = np.random.default_rng(5)
    # After 0 or 1 the symbol five places back decides, so only attention can know it.
    texts = []
    for _ in range(60):
        t = list(g.integers(2, 12, 6))
        while len(t) < 120:
            t += [int(g.integers(0, 2)), t[-5], *g.integers(2, 12, 4)]
        texts.append(np.array(t))
    counts = np.bincount(np.concatenate(texts), minlength=12)
    symbols = attention.Symbols(counts, texts)
    held, trainer = [symbols.of[t] for t in texts[:10]], attention.Trainer(attention.initial(symbols), symbols, 0.01)
    before = attention.score(trainer.p, symbols, held).sum()
    for _ in range(30):
        trainer.epoch([symbols.of[t] for t in texts[10:]], 16)
    after = attention.score(trainer.p, symbols, held).sum()
    assert after > 0.95 * before and after > attention.score(attention.without_attention(trainer.p), symbols, held).sum()


def test_lm_scores(docs):
    got = sorted((r for r in rows(lmscore.lm_scores(docs, PATH, 49407))), key=lambda r: (r.doc_id is not None, r.doc_id or 0))
    order = [3, *sorted([i for i in range(len(TEXTS)) if i != 3] + [5])]
    held = {i: i != 3 and zlib.crc32(str(i).encode()) % 7 == 2 for i in range(len(TEXTS))}
    tokens = {i: [*(TEXTS[i] or "").encode().lower().split(), None] for i in range(len(TEXTS))}
    counts = Counter(w for i in order if not held[i] for w in tokens[i])
    n, v = sum(counts.values()), len(counts)
    for i, r in zip(order, got, strict=True):
        assert (r.held_out, r.n_tokens, r.n_known, r.train_tokens) == (held[i], len(tokens[i]), sum(w in counts for w in tokens[i]), n)
        assert math.isclose(r.base_score, sum(math.log10((counts[w] + 1) / (n + v + 1)) for w in tokens[i]), rel_tol=1e-9)
        assert r.score < 0
    again = sorted((r for r in rows(lmscore.lm_scores(docs, PATH, 49407))), key=lambda r: (r.doc_id is not None, r.doc_id or 0))
    assert [(r.doc_id, round(r.score, 3)) for r in again] == [(r.doc_id, round(r.score, 3)) for r in got]
    assert rows(lmscore.lm_scores(docs.limit(0), PATH, 49407)) == []


def test_training_windows_cover_whole_texts():
    g = np.random.default_rng(2)
    for n in (1, 2, attention.STRIDE, attention.STRIDE + 1, 20_000):
        t = g.integers(0, 50, n)
        x, y = attention.tiles(t, 50)
        assert y[y >= 0].tolist() == t.tolist()
        assert x[:, attention.LEAD :][y >= 0].tolist() == [50, *t[:-1]]
        assert all((b[: attention.LEAD] == a[-attention.LEAD :]).all() for a, b in zip(x, x[1:], strict=False))


def test_training_sees_every_text(spark):
    g = np.random.default_rng(3)
    texts = [g.integers(0, 40, int(n)).astype("<u2") for n in g.integers(1, 300, 50)]
    df = spark.createDataFrame([(i, t.tobytes()) for i, t in enumerate(texts)], "uid long, ids binary").repartition(3)
    counts = np.bincount(np.concatenate(texts), minlength=40)
    symbols, p = lmscore.start(df, np.dtype("<u2"), counts)
    once = lmscore.train(df, np.dtype("<u2"), symbols, p, 0.0)
    assert all(np.allclose(once[k], p[k], atol=1e-6) for k in p)
    pools = list(lmscore.pooled(iter([__import__("pyarrow").record_batch([[t.tobytes() for t in part]], ["ids"]) for part in (texts[:7], texts[7:])]), 500))
    assert [r for part in pools for r in part] == [t.tobytes() for t in texts]
