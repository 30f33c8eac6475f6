"""The training-data operators against brute force, and their defined results in edge cases."""

import hashlib
import random
import re
import zlib

import numpy as np
import pytest

from nearspark.llm import automaton, bitslice, decontam, langid, minhash, packing, quality, secrets, substring, tokens, wrappers

ALIEN = "doc_id long, text string, lang string, source string, n_chars long, n int, a long, b long, id long, key long, digest string"


def docs(spark, texts, start=0):
    rows = [(start + i, t, "en", "s", len(t or ""), 1, 2, 3, 4, 5, "x") for i, t in enumerate(texts)]
    return spark.createDataFrame(rows, ALIEN)


WORDS = [f"w{i}" for i in range(60)]


def prose(n, seed):
    return " ".join(random.Random(seed).choices(WORDS, k=n))


@pytest.fixture(scope="module")
def mixed():
    """Texts with copies, near copies, repeats inside, shared passages, empty and long ones."""
    base = [prose(80, i) for i in range(6)]
    near = [b.replace("w1 ", "zz ", 1) for b in base[:3]] + [base[0] + " extra tail words"]
    passage = prose(25, 99)
    shared = [f"{prose(15, 50)} {passage}", f"{passage} {prose(10, 51)}", passage, "a " * 60]
    return [*base, *base[:2], *near, *shared, None, "", "   ", "One", "one", "two words", "Two  Words", prose(3000, 7), prose(3000, 7) + " end", "x" * 50_000]


def pairs_by_brute(texts, size, percent):
    def own(t):
        w = re.findall(r"[^\x20\x09-\x0D]+", (t or "").translate({c: c + 32 for c in range(65, 91)}))
        return {tuple(w[i : i + size]) for i in range(max(1, len(w) - size + 1))} if w else set()

    sets = [own(t) for t in texts]
    top = list(range(len(texts)))
    for i in range(len(texts)):
        for j in range(i):
            n = len(sets[i] & sets[j])
            if n and 100 * n >= percent * len(sets[i] | sets[j]):
                a, b = top[i], top[j]
                top = [min(a, b) if x in (a, b) else x for x in top]
    return [len(s) for s in sets], top


@pytest.mark.parametrize("size", [2, 5])
def test_near_duplicates(spark, mixed, size):
    got = {r.doc_id: r for r in minhash.near_duplicates(docs(spark, mixed), size).collect()}
    n, top = pairs_by_brute(mixed, size, 80)
    assert [got[i].n_shingles for i in range(len(mixed))] == n
    assert [got[i].component_id for i in range(len(mixed))] == top
    assert all(r.kept == (r.doc_id == r.component_id) for r in got.values())


def test_near_duplicates_edges(spark):
    assert minhash.near_duplicates(docs(spark, [])).count() == 0
    again = docs(spark, ["a b c d", "a b c d"]).unionAll(docs(spark, ["a b c d"])).unionAll(spark.createDataFrame([(None, "a b c d", None, None, None, None, None, None, None, None, None)], ALIEN))
    got = [(r.doc_id, r.component_id, r.kept) for r in minhash.near_duplicates(again).collect()]
    assert sorted(got, key=str) == sorted([(0, 0, True), (0, 0, True), (1, 0, False), (None, None, True)], key=str)


def test_large_bucket_links(spark):
    """Many near copies of one text, whose pairs lie on both sides of the threshold."""
    rng = random.Random(4)
    base = prose(120, 1).split()
    texts = []
    for _ in range(60):
        own = list(base)
        for _ in range(rng.randint(0, 16)):
            own[rng.randrange(120)] = f"x{rng.randrange(10**6)}"
        texts.append(" ".join(own))
    got = {r.doc_id: r.component_id for r in minhash.near_duplicates(docs(spark, texts), 2, turns=0, few=2).collect()}
    assert [got[i] for i in range(60)] == pairs_by_brute(texts, 2, 80)[1]


def test_minmax_estimate():
    perms = minhash.Permutations(256, 8)
    rng = np.random.default_rng(0)
    x = rng.integers(0, 2**64, 500, np.uint64)
    y = np.concatenate([x[:400], rng.integers(0, 2**64, 100, np.uint64)])
    same = (perms.signature(np.sort(x)) == perms.signature(np.sort(y))).mean()
    assert abs(same - 400 / 600) < 0.08


def dedup_by_brute(texts):
    words = [re.findall(r"[^\x20\x09-\x0D]+", t or "") for t in texts]
    seen, out = set(), []
    for w in words:
        keep = [True] * len(w)
        for i in range(len(w) - 19):
            key = tuple(w[i : i + 20])
            if key in seen:
                keep[i : i + 20] = [False] * 20
            seen.add(key)
        kept = [x for x, k in zip(w, keep, strict=True) if k]
        out.append((len(w), len(w) - len(kept), hashlib.sha256(" ".join(kept).encode()).hexdigest()))
    return out


@pytest.mark.parametrize(("batches", "fanout"), [(1, 1), (3, 2), (4, 1)])
def test_substring_dedup(spark, mixed, batches, fanout):
    got = {r.doc_id: (r.n_words, r.n_removed, r.kept_sha256) for r in substring.deduplicate(docs(spark, mixed), batches=batches, fanout=fanout).collect()}
    assert [got[i] for i in range(len(mixed))] == dedup_by_brute(mixed)


def test_substring_edges(spark):
    assert substring.deduplicate(docs(spark, [])).count() == 0
    text = prose(30, 3)
    twice = docs(spark, [text]).unionAll(docs(spark, [text]))
    assert {r.n_removed for r in substring.deduplicate(twice).collect()} == {0}


@pytest.mark.parametrize("limit", [1 << 20, 200])
def test_decontamination(spark, mixed, limit):
    items = [(1, prose(80, 2)[:200].rsplit(" ", 1)[0].upper()), (2, "two words"), (3, None), (4, ""), (5, "w1"), (10, prose(25, 99)), (11, prose(25, 99)), (12, "not there at all")]
    bench = spark.createDataFrame(items, "item_id long, text string")
    low = lambda t: re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", (t or "").translate({c: c + 32 for c in range(65, 91)}))
    windows = {}
    for i, t in items:
        w = low(t)
        for k in range(max(1, len(w) - 9) if w else 0):
            windows.setdefault(tuple(w[k : k + 10]), set()).add(str(i))
    want = []
    for t in mixed:
        w, hit, own = low(t), set(), set()
        for size in {len(x) for x in windows}:
            for k in range(len(w) - size + 1):
                if found := windows.get(tuple(w[k : k + size])):
                    hit |= set(range(k, k + size))
                    own |= found
        want.append((len(w), len(hit), len(own), hashlib.sha256(",".join(sorted(own)).encode()).hexdigest(), bool(own)))
    got = {r.doc_id: tuple(r)[1:] for r in decontam.contamination(docs(spark, mixed), bench, limit=limit).collect()}
    assert [got[i] for i in range(len(mixed))] == want
    left = [r.doc_id for r in decontam.clean(docs(spark, mixed), bench, limit=limit).collect()]
    assert sorted(left) == [i for i, w in enumerate(want) if not w[4]]
    assert decontam.contamination(docs(spark, mixed), bench.limit(0)).where("contaminated").count() == 0
    assert decontam.contamination(docs(spark, []), bench).count() == 0
    best = {r.item_id: r.length for r in decontam.longest_matches(docs(spark, mixed), bench, limit=limit).collect()}
    assert best["10"] >= 25


@pytest.mark.parametrize("limit", [1 << 20, 200])
def test_longest_matches_of_each_item(spark, mixed, limit):
    """Each item has its own length and place, against all pairs of places."""
    a, b, c = ([f"{x}{i}" for i in range(n)] for x, n in (("a", 100), ("b", 40), ("c", 12)))
    texts = [*a, "gap", *b[5:15], "gap", "gap", *c], [*b[:12], *c[:11]], ["c0"] * 3 + ["tie"] * 30, b[20:39]
    texts = [" ".join(t) for t in texts] + [t or "" for t in mixed[:14]]
    items = [("A", " ".join(a)), ("B", " ".join(b)), ("C", " ".join(c)), ("D", "tie " * 14), ("E", "gap"), ("F", mixed[8]), ("B", "zz " * 3), ("G", "none of it")]
    want = {}
    for name, item in items:
        w = item.lower().split()
        for d, t in enumerate(texts):
            x = re.findall(r"[0-9a-z]+", t.lower())
            for i in range(len(x)):
                for j in range(len(w)):
                    n = 0
                    while i + n < len(x) and j + n < len(w) and x[i + n] == w[j + n]:
                        n += 1
                    if n >= min(10, len(w)):
                        want[name] = max(want.get(name, (0, 0, 0)), (n, -d, -i))
    bench = spark.createDataFrame(items, "item_id string, text string")
    got = {r.item_id: (r.length, -r.doc_id, -r.word) for r in decontam.longest_matches(docs(spark, texts), bench, limit=limit).collect()}
    assert got == want and got["A"] == (100, 0, 0) and got["B"] == (19, -3, 0) and got["C"] == (12, 0, -113)


def plain_spans(text):
    both = lambda w: "".join(f"[{c.upper()}{c}]" if c.isalpha() else c for c in w)
    keys = "|".join(map(both, ("password", "passwd", "secret", "token"))) + f"|{both('api')}_?{both('key')}"
    rules = (("assign", rf"""({keys})["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)"""), ("access", "AKIA[A-Z0-9]+"), ("hex", "[0-9a-f]+"))
    out = []
    for k, (kind, rule) in enumerate(rules):
        for m in re.finditer(rule, text):
            if len(m[2] if kind == "assign" else m[0]) >= {"assign": 6, "access": 20, "hex": 24}[kind]:
                out.append((m.start(), k, m.end(), kind))
    return [(a, kind, b) for a, _, b, kind in sorted(out)]


def test_secret_scan(spark):
    rng = random.Random(2)
    bits = ["token", "Secret", "=", ":", " ", '"', "AKIA", "abcdef0123456789abcdef01", "X", "é", "\n", "passwd", "api_key", "APIKEY", "q9", "0" * 9, "Z" * 12, "日"]
    texts = ["".join(rng.choices(bits, k=rng.randint(0, 40))) for _ in range(500)] + [None, "", "a" * 60_000, "token=token=token = abcdefgh"]
    got = {r.doc_id: r for r in secrets.scan_secrets(docs(spark, texts)).collect()}
    for i, t in enumerate(texts):
        want = plain_spans(t or "")
        assert (got[i].n_assign, got[i].n_access, got[i].n_hex) == tuple(sum(s[1] == k for s in want) for k in secrets.BASE)
        assert got[i].base_sha256 == hashlib.sha256(",".join(f"{k}:{a}:{b}" for a, k, b in want).encode()).hexdigest()
    clean = {r.doc_id: r for r in secrets.redact(docs(spark, texts)).collect()}
    assert len(clean) == len(texts) and clean[500].text is None and clean[501].text == ""
    assert all(t == clean[i].text for i, t in enumerate(texts) if got[i].spans == "" and t)
    assert secrets.scan_secrets(docs(spark, [])).count() == 0
    vendor = secrets.find([b"x ghp_" + b"a1B2" * 9 + b" -----BEGIN RSA PRIVATE KEY----- xoxb-" + b"1234567890" * 2])[0]
    assert [s[1] for s in vendor] == ["vendor", "pem", "chat"]


@pytest.mark.parametrize("pattern", ["a(b|cd)*e", "[a-c]{2,4}x?", "x+y|z{3}", r"\x41[^0-9]b"])
def test_automaton(pattern):
    dfa = automaton.compile_rules([(pattern, False)], anchored=True)
    rows, good = automaton.by_byte(dfa)
    rng = random.Random(1)
    for _ in range(400):
        text = "".join(rng.choices("abcdexyzA0", k=rng.randint(0, 8)))
        want = max((n for n in range(len(text) + 1) if re.fullmatch(pattern, text[:n])), default=-1)
        assert automaton.longest(dfa, rows, good, text.encode(), 0) == want


def test_lanes_agree_with_one_lane():
    dfa = secrets.combined()
    data = np.frombuffer(("\n".join(prose(40, i) + f" token = '{i:08d}abc' " + "f" * (i % 50) for i in range(200))).encode(), np.uint8)
    one = sorted(map(tuple, np.column_stack(automaton.scan(dfa, data, lane=1 << 30)).tolist()))
    assert one == sorted(map(tuple, np.column_stack(automaton.scan(dfa, data, lane=64, few=1)).tolist())) and one


def test_token_counts(spark):
    counter = tokens.counter(tokens.model_path("piece_bpe_32k.model"))
    rng = random.Random(5)
    bits = ["a", " ", "  ", "▁", "the", "é", "\n", "\t", "日本", "<s>", "<unk>", "0x0A", "ing", "   x", "　"]
    texts = ["".join(rng.choices(bits, k=rng.randint(0, 14))) for _ in range(800)] + [None, "", " ", "word " * 20_000, "x" * 30_000]
    got = {r.doc_id: r for r in tokens.count_tokens(docs(spark, texts)).collect()}
    for i, t in enumerate(texts):
        n = len(counter.model.encode(t or ""))
        assert (got[i].n_tokens, got[i].n_bytes, got[i].over_limit) == (n, len((t or "").encode()), n > 4096)
    assert tokens.count_tokens(docs(spark, [])).count() == 0
    assert counter.independent and len(counter.proved) > 10_000 and all(len(counter.model.encode(w)) == 1 for w in counter.proved[:200])


def test_packing(spark, mixed):
    tok = packing.tokenizer("byte_bpe_50k.json")
    texts = [*mixed, "<|endoftext|> a  b", "日本語 text ² ½", *[prose(n, n) for n in range(5, 900, 9)]]
    rows = packing.pack(docs(spark, texts), open_windows=8).collect()
    ids = [[*tok.encode(t or "", add_special_tokens=False).ids, 1] for t in texts]
    for i, own in enumerate(ids):
        parts = sorted((r for r in rows if r.doc_id == i), key=lambda r: r.start)
        assert [p.start for p in parts] == np.cumsum([0] + [p.length for p in parts])[:-1].tolist() and sum(p.length for p in parts) == len(own)
        assert all(p.doc_tokens == len(own) and p.ids_crc32 == zlib.crc32(np.array(own[p.start : p.start + p.length], "<u4").tobytes()) for p in parts)
    fill = {}
    for r in sorted(rows, key=lambda r: (r.sequence_id, r.offset)):
        assert r.offset == fill.get(r.sequence_id, 0) and r.length > 0
        fill[r.sequence_id] = r.offset + r.length
    padding = sum(2048 - f for f in fill.values() if f & (f - 1))
    assert max(fill.values()) <= 2048 and padding < 0.1 * sum(fill.values())
    assert packing.pack(docs(spark, [])).count() == 0


def test_packing_of_many_small_partitions(spark):
    """Last windows of partitions are gathered: padding stays under one percent at 200 of them, ids and pieces stay whole."""
    texts = [prose(5 + n % 300, n) for n in range(1000)]
    rows = packing.pack(docs(spark, texts).repartition(200), gather=64).collect()
    tok = packing.tokenizer("byte_bpe_50k.json")
    fill = {}
    for r in sorted(rows, key=lambda r: (r.sequence_id, r.offset)):
        assert r.offset == fill.get(r.sequence_id, 0)
        fill[r.sequence_id] = r.offset + r.length
    assert sum(2048 - f for f in fill.values() if f & (f - 1)) < 0.01 * sum(fill.values()) and max(fill.values()) <= 2048
    for i in range(0, 1000, 37):
        own = [*tok.encode(texts[i], add_special_tokens=False).ids, 1]
        parts = sorted((r for r in rows if r.doc_id == i), key=lambda r: r.start)
        assert sum(p.length for p in parts) == len(own) and [p.start for p in parts] == np.cumsum([0] + [p.length for p in parts])[:-1].tolist()
        assert all(p.ids_crc32 == zlib.crc32(np.array(own[p.start : p.start + p.length], "<u4").tobytes()) for p in parts)


def test_top_k_beyond_64_bits(spark):
    """Components up to the largest doubles: exact order, scores shown at the ends of 64 bits, no failure; clashing columns."""
    rng = random.Random(8)
    big = [[rng.choice([-1, 1]) * rng.choice([1.5, 1e15, 1e17, 1e30, 1e200]) for _ in range(3)] for _ in range(60)] + [[0.0] * 3, [-0.0] * 3, [1e308, 1e308, 0.0], [1e307, 0.0, 0.0]]
    frame = spark.createDataFrame([(i, v, 1, 2, "x") for i, v in enumerate(big)], "vec_id long, embedding array<double>, score int, rank int, dim string")
    whole = {i: [int(np.floor(64 * x)) if abs(x) < 2**50 else 64 * int(x) for x in v] for i, v in enumerate(big) if max(map(abs, v)) * 64 < float("inf")}
    for blocks in (1000, 16):
        got = {}
        for r in bitslice.search(frame, 20, 20, block_rows=blocks, block_queries=2).orderBy("query_id", "rank").collect():
            got.setdefault(r.query_id, []).append((r.vec_id, r.score))
        for i in (0, 20, 40, 60):
            order = sorted((-sum(a * b for a, b in zip(whole[i], whole[j], strict=True)), j) for j in whole if j != i)[:20]
            assert got[i] == [(j, max(-(2**63), min(2**63 - 1, -s))) for s, j in order]


def test_exact_top_k(spark):
    rng = np.random.default_rng(6)
    v = rng.normal(size=(300, 6))
    v[40:120] = v[40]  # many ties
    rows = [(int(i), [float(x) for x in r]) for i, r in enumerate(v)] + [(400, None), (401, [1.0, None] * 3), (402, [float("nan")] * 6), (403, [1.0] * 5), (403, [1.0] * 5), (420, [1.0] * 5), (440, [])]
    frame = spark.createDataFrame([(*r, "x") for r in rows], "vec_id long, embedding array<double>, label string")
    for blocks in (1000, 64):
        got = {}
        for r in bitslice.search(frame, 20, 20, block_rows=blocks, block_queries=4).orderBy("query_id", "rank").collect():
            got.setdefault(r.query_id, []).append((r.rank, r.vec_id, r.score))
        q = np.floor(64 * v).astype(int)
        for i in range(0, 300, 20):
            order = sorted((-int(q[i] @ q[j]), j) for j in range(300) if j != i)[:20]
            assert got[i] == [(k + 1, j, -s) for k, (s, j) in enumerate(order)]
        assert got[420] == [(1, 403, 5 * 4096), (2, 403, 5 * 4096)] and set(got) == {*range(0, 300, 20), 420}
    assert bitslice.search(frame.limit(0)).count() == 0


def test_language(spark, sf):
    table = spark.read.parquet(f"{sf}/documents.parquet")
    model = langid.learned(table)
    got = langid.identify(table, model)
    joined = got.join(table.select("doc_id", "lang"), "doc_id")
    held = joined.where("held_out").selectExpr("avg(CAST(lang = lang_pred AS INT)) a").first().a
    assert held > 0.95
    assert {r.doc_id for r in got.where("held_out").collect()} == {r.doc_id for r in table.collect() if zlib.crc32(str(r.doc_id).encode()) % 4 == 2}
    odd = {r.doc_id: r for r in langid.identify(docs(spark, [None, "", "123 !?", "the and of", "word " * 30_000]), model).collect()}
    assert [odd[i].lang_pred for i in range(3)] == ["und"] * 3 and all(0 <= r.score <= 1 for r in odd.values()) and odd[3].lang_pred == "en"
    none = langid.learned(table.limit(0))
    assert none is None and {r.lang_pred for r in langid.identify(docs(spark, ["some text"]), none).collect()} == {"und"}


def test_language_by_brute(spark, sf):
    """Scores of the vectorised kernel against sums written out subword by subword, and rejection of what is no language."""
    table = spark.read.parquet(f"{sf}/documents.parquet")
    model = langid.learned(table)
    rows = {r.doc_id: r.text for r in table.where("text IS NOT NULL").limit(40).collect()}
    got = {r.doc_id: r for r in langid.identify(table, model).collect()}
    for i, text in rows.items():
        data = langid.prepared(text)
        logits, n = np.zeros(len(model.languages)), 0
        for size in langid.SUBWORDS:
            for at in range(len(data) - 4):
                h = 2166136261 + size
                for c in data[at : at + size]:
                    h = (h ^ c) * 16777619 % 2**32
                logits += model.table[:, (h ^ h >> 15) & (langid.BUCKETS - 1)]
                n += 1
        z = (logits / max(1, n) + model.bias) / model.temperature
        p = np.exp(z - z.max()) / np.exp(z - z.max()).sum()
        if got[i].lang_pred != "und":
            assert got[i].lang_pred == model.languages[int(p.argmax())] and abs(got[i].score - p.max()) < 1e-4
    assert all(r.accepted == (r.lang_pred != "und" and r.score >= model.floor) for r in got.values())
    held = [r.accepted for r in got.values() if r.lang_pred != "und"]
    assert 0.9 < sum(held) / len(held) <= 1
    whole = langid.heaps("word " * 9000 + "last")
    assert len(whole) == 6 and sum(n.sum() for _, n in whole) > 3 * 45_000


def test_quality(spark, sf):
    table, labels = (spark.read.parquet(f"{sf}/{t}.parquet") for t in ("documents", "labels"))
    scorer = quality.fit(table, labels)
    rows = quality.score(table, scorer).join(labels, "doc_id").collect()
    clean = [r.keep for r in rows if r.quality and not r.toxic]
    junk = [r.keep for r in rows if not r.quality]
    assert sum(clean) / len(clean) > 0.97 and sum(junk) / len(junk) < 0.15
    for prior, accuracy in scorer.defects.values():
        assert abs(prior.sum() - 1) < 1e-9 and (accuracy > 0).all() and (accuracy <= 1).all()
    odd = docs(spark, [None, "", "Fine words stand here."])
    assert quality.accepted(odd, scorer).count() == 3 and quality.score(odd, scorer).where("keep").count() == 3
    assert quality.score(docs(spark, []), quality.fit(docs(spark, []))).count() == 0


PAGE = """<!DOCTYPE html><html><head><title>T {i}</title><style>p{{}}</style><script>var x="</p>";</script></head><body class="sidebar-left">
<header>Site name</header><nav><a href="/">Home</a></nav><div class="cookie-notice">We use cookies {i}</div><div class="ad">Buy {i}</div>
<main><div class="story"><h1>Title&nbsp;{i}</h1><p>First   para {i} of<br>text &amp; more<p>Second <b>bold {i}</p><ul><li>One {i}<li>Two {i}</ul><form>Sign up {i}</form>
<p class="share">Share {i}</p><p>Always the same line.</p></div><div class="comments"><p>Nice post {i}!</p></div></main><aside>Links {i}</aside><footer>&copy; {i}</footer></body></html>"""


def test_main_text(spark):
    pages = [(i, f"https://h{i % 2}.example.org/{i}", PAGE.format(i=i), "x") for i in range(24)]
    pages += [(100, None, None, "x"), (101, "no url", "", "x"), (102, "https://h0.example.org/z", "plain &lt;text&gt; " * 3, "x"), (103, "https://solo.example.org/", PAGE.format(i=7), "x")]
    got = {r.page_id: r for r in wrappers.main_text(spark.createDataFrame(pages, "page_id long, url string, html string, wrapper string")).collect()}
    want = "Title {i}\nFirst para {i} of text & more\nSecond bold {i}\nOne {i}\nTwo {i}"
    for i in range(24):
        assert got[i].text == want.format(i=i), got[i].text  # the line that is the same on all pages is template
    assert got[100].text == "" and got[101].text == "" and got[102].text == " ".join(["plain <text>"] * 3)
    assert got[103].text == want.format(i=7) + "\nAlways the same line." and all(r.n_chars == len(r.text) for r in got.values())
    assert wrappers.main_text(spark.createDataFrame([], "page_id long, url string, html string")).count() == 0


def page_texts(spark, pages):
    rows = [(i, f"https://{host}/{i}", page) for i, (host, page) in enumerate(pages)]
    return [r.text for r in wrappers.main_text(spark.createDataFrame(rows, "page_id long, url string, html string")).orderBy("page_id").collect()]


def test_main_text_beside_the_largest_part(spark):
    """Heading and lead stay beside a section with most of the text, and so does a second section of the same name."""
    page = "<body><article><h1>Head {i}</h1><p>Lead {i}</p><section class=s><p>{long}</p></section><section class=s><p>Second {i}</p></section></article></body>"
    for n in (1, 3, 6):
        got = page_texts(spark, [("a.org", page.format(i=i, long=f"text {i} " * 100)) for i in range(n)])
        assert got == [f"Head {i}\nLead {i}\n{(f'text {i} ' * 100).strip()}\nSecond {i}" for i in range(n)]


def test_main_text_template_of_all_pages(spark):
    """Template goes after 400 children, on hosts of two or three pages, and though other layouts are among the pages."""
    flat = lambda i: "<body>" + "".join(f"<p>{i} line {k}</p>" for k in range(450)) + "<p>Call us</p></body>"
    got = page_texts(spark, [("long.org", flat(i)) for i in range(5)])
    assert [t.split("\n")[-1] for t in got] == [f"{i} line 449" for i in range(5)]
    short = "<body><p>Own {i}</p><p>Call us</p></body>"
    assert page_texts(spark, [("two.org", short.format(i=i)) for i in range(2)] + [("one.org", short.format(i=9))]) == ["Own 0", "Own 1", "Own 9\nCall us"]
    mixed_up = [("m.org", short.format(i=i)) for i in range(20)] + [("m.org", f"<body><div>Other {i}</div></body>") for i in range(12)]
    assert page_texts(spark, mixed_up) == [f"Own {i}" for i in range(20)] + [f"Other {i}" for i in range(12)]
    again = [("r.org", short.format(i=0) + f"<nav>{k}</nav>") for k in range(3)]  # pages of the same text are one page
    assert page_texts(spark, again) == ["Own 0\nCall us"] * 3


def nameless(page):
    """The page with all parts as plain <div>: nothing tells by its name what it is."""
    page = re.sub(r"<(nav|header|footer|aside|article|main|section)\b[^>]*>", "<div>", page)
    return re.sub(r"</(nav|header|footer|aside|article|main|section)>", "</div>", re.sub(r"<div [^>]*>", "<div>", page))


def test_main_text_of_pages_without_names(spark, sf):
    """Pages of the tables whose parts are all plain: the wrapper finds the articles, a plain extractor does not."""
    from pyspark.sql import functions as F

    table = spark.read.parquet(f"{sf}/pages.parquet")
    want = {r.page_id: r.text for r in wrappers.main_text(table).collect()}
    bare = [(r.page_id, "https://one.example.org/", nameless(r.html)) for r in table.collect()]
    frame = spark.createDataFrame(bare, "page_id long, url string, html string")
    got = {r.page_id: r.text for r in wrappers.main_text(frame).collect()}
    assert got == want
    plain = {i: wrappers.extract(page, None) for i, _, page in bare}
    assert all(plain[i] != want[i] and want[i] in plain[i] for i in want)
    assert frame.select(F.col("html").contains("<nav").alias("x")).where("x").count() == 0


def tree_matching_by_brute(a, b):
    """Matched nodes of two (name, children) trees, straight from the definition."""
    if a[0] != b[0]:
        return 0
    m = [[0] * (len(b[1]) + 1) for _ in range(len(a[1]) + 1)]
    for i, x in enumerate(a[1], 1):
        for j, y in enumerate(b[1], 1):
            m[i][j] = max(m[i - 1][j], m[i][j - 1], m[i - 1][j - 1] + tree_matching_by_brute(x, y))
    return m[-1][-1] + 1


def test_simple_tree_matching():
    rng = random.Random(3)

    def grown(depth):
        kids = [grown(depth - 1) for _ in range(rng.randint(0, 4))] if depth else []
        return rng.choice("abc"), kids

    def slot(t):
        out = wrappers.Slot(t[0])
        out.kids = [slot(k) for k in t[1]]
        return wrappers._shaped(out)

    matcher = wrappers.Matcher()
    for _ in range(200):
        a, b = ("r", grown(3)[1]), ("r", grown(3)[1])
        assert matcher.size(slot(a), slot(b)) == tree_matching_by_brute(a, b)
    x, y = rng.choices(range(3), k=60), rng.choices(range(3), k=90)
    table, none = np.eye(3, dtype=np.int64), np.zeros
    whole = matcher.trace(table, np.array(x), np.array(y), none(60, np.int64), none(90, np.int64), 0, 0)
    assert len(whole) == int(matcher.last(table, np.array(x), np.array(y))[-1]) and all(x[i] == y[j] for i, j in whole)


def test_wrappers_of_many_tasks(spark):
    """One host dealt over many partitions, pages of changing length, equal pages, deep and long ones: one template."""
    rows = []
    for i in range(300):
        body = "".join(f"<p>Text {i} {k} of this page</p>" for k in range(1 + i % 9))
        rows.append((i, "https://big.org/", f"<body><div><a href=x>Link {i}</a> <a href=y>More {i}</a></div><div><h1>Head {i}</h1>{body}<p>Follow us</p></div><div>Small {i}</div></body>"))
    rows += [(1000 + k, "https://big.org/", rows[0][2]) for k in range(400)]
    rows += [(2000, "https://big.org/", "<div>" * 3000 + "deep"), (2001, "https://big.org/", "<body><div><h1>H</h1>" + "".join(f"<p>w{k}</p>" for k in range(5000)))]
    frame = spark.createDataFrame(rows, "page_id long, url string, html string").repartition(40)
    got = {r.page_id: r.text for r in wrappers.main_text(frame).collect()}
    for i in range(300):
        assert got[i] == "\n".join([f"Head {i}", *(f"Text {i} {k} of this page" for k in range(1 + i % 9))])
    assert all(got[1000 + k] == got[0] for k in range(400)) and got[2001] == "\n".join(["H", *(f"w{k}" for k in range(5000))])


CLASHING = "h host term toxic features pattern component_id kept score keep spans n_words n_hit start length sequence_id held_out lang_pred item_id mark hit".split()
ODD = [None, "", " \n", "tie tie tie", "tie tie tie", "password = hunter2abc", prose(40, 8), prose(40, 8), "long " * 30_000]


@pytest.fixture(scope="module")
def odd(spark):
    """Nulls in every column, repeated rows, ties, empty and long texts, columns named as the operators name theirs."""
    from pyspark.sql import functions as F

    frame = docs(spark, ODD).unionAll(docs(spark, ODD[3:5], 3))
    frame = frame.unionAll(spark.createDataFrame([(None,) * len(frame.columns), (None, "no id", *(None,) * (len(frame.columns) - 2))], frame.schema))
    return frame.select("*", *(F.lit("x").alias(c) for c in CLASHING))


@pytest.mark.parametrize("name", ["minhash", "langid", "tokens", "substring", "packing", "decontam", "quality", "secrets"])
def test_every_odd_row_has_a_result(spark, odd, name):
    bench = spark.createDataFrame([(1, "tie tie tie", "x"), (2, None, None), (None, "", "x")], "item_id long, text string, doc_id string")
    labels = spark.createDataFrame([(3, None, 1, "x"), (3, 1, 1, "x"), (4, 0, None, None), (None, 1, 1, "x"), (4, 0, 0, "x")], "doc_id long, quality int, toxic int, text string")
    runs = {
        "minhash": minhash.near_duplicates,
        "langid": lambda d: langid.identify(d, langid.learned(d)),
        "tokens": tokens.count_tokens,
        "substring": substring.deduplicate,
        "packing": packing.pack,
        "decontam": lambda d: decontam.contamination(d, bench),
        "quality": lambda d: quality.score(d, quality.fit(d, labels)),
        "secrets": secrets.scan_secrets,
    }
    ids = lambda rows: sorted((-1 if r.doc_id is None else r.doc_id) for r in rows)
    want, got = odd.select("doc_id").collect(), runs[name](odd).collect()
    if name == "packing":  # one row a piece
        assert sum(r.start == 0 for r in got) == len(want) and set(ids(got)) == set(ids(want))
    else:
        assert ids(got) == ids(want)
    empty = runs[name](odd.limit(0))
    assert empty.count() == 0 and empty.columns == runs[name](odd).columns


def test_stages_on_odd_rows(spark, odd, sf):
    import corpus_pipeline as P

    for _, stage in P.STAGES[:-1]:
        after = stage(spark, odd, sf)
        assert after.columns == odd.columns and 0 < after.count() <= odd.count()
        assert stage(spark, odd.limit(0), sf).count() == 0


def test_last_stage_on_odd_rows(spark, odd, sf):
    import corpus_pipeline as P

    pack = P.STAGES[-1][1]
    got = pack(spark, odd, sf)
    assert got.where("start = 0").count() == odd.count() and got.columns == pack(spark, odd.limit(0), sf).columns
    assert pack(spark, odd.limit(0), sf).count() == 0


def test_odd_pages(spark):
    """Nulls in every column, repeated rows, columns named as the operator names its own, broken and very long markup."""
    rows = [(1, "https://x.org/a", PAGE.format(i=1), "h", "t", 1), (1, "https://x.org/a", PAGE.format(i=1), "h", "t", 1), (None, None, None, None, None, None), (2, None, "<p>no url", "h", "t", 2)]
    rows += [(3, "https://x.org/c", "<div" * 2000, "h", "t", 3), (4, "", "</p></div><b>open <i>never closed", "h", "t", 4), (5, "https://x.org/e", "<p>" + "word " * 200_000, "h", "t", 5)]
    got = wrappers.main_text(spark.createDataFrame(rows, "page_id long, url string, html string, host string, wrapper string, place int"))
    found = {r.page_id: r.text for r in got.collect()}
    assert got.columns == ["page_id", "url", "text", "n_chars"] and got.count() == len(rows)
    assert found[None] == "" and found[2] == "no url" and found[4] == "open never closed" and len(found[5]) == 200_000 * 5 - 1
    assert found[1].startswith("Title 1\nFirst para 1 of text & more")


def test_share_of_suspect_stems(spark):
    """Toxic texts of stems that clean ones hold now and then: only their share tells them apart, for words never seen too."""
    rng = random.Random(9)
    plain = [a + b + c for a in "bdk" for b in "aeiou" for c in "lmnrt"]
    make = lambda share: " ".join(f"grum{rng.choice('abcdefgh')}{rng.choice('abcdefgh')}" if rng.random() < share else rng.choice(plain) for _ in range(150))
    toxic = [int(i % 8 == 0) for i in range(400)]
    frame = docs(spark, [make(0.06 if t else 0.0005) for t in toxic])
    labels = spark.createDataFrame([(i, 1, t) for i, t in enumerate(toxic[:200])], "doc_id long, quality int, toxic int")
    scorer = quality.fit(frame, labels)
    assert "grum*" in scorer.lexicon.wide and scorer.speech[quality.bucket("grum*")] < 0
    got = {r.doc_id: r.keep for r in quality.score(frame, scorer).collect()}
    assert [got[i] for i in range(200, 400)] == [not t for t in toxic[200:]]
    new = docs(spark, [" ".join(["grumzz"] * 4 + rng.choices(plain, k=100)), " ".join(["prumzz"] * 4 + rng.choices(plain, k=100))])
    assert [r.keep for r in quality.score(new, scorer).orderBy("doc_id").collect()] == [False, True]


def test_estimate_outvotes_one_loose_labeller():
    """Labellers of known accuracy: the estimate finds it without labels, and its posterior beats any single bad vote."""
    rng = np.random.default_rng(1)
    truth = (rng.random(20_000) > 0.15).astype(int)  # 1 is good
    right = {13: (0.95, 0.99), 14: (0.9, 0.98), 15: (0.9, 0.99), 16: (0.98, 0.8)}  # of bad and of good documents
    rows = np.full((len(truth), quality.LABELLERS), quality.NONE)
    for j, p in right.items():
        ok = rng.random(len(truth)) < np.where(truth == 1, p[1], p[0])
        rows[:, j] = np.where(ok, truth, 1 - truth)
    patterns = {}
    for r in rows.tolist():
        patterns["".join(map(str, r))] = patterns.get("".join(map(str, r)), 0) + 1
    model = quality.estimate(patterns)
    prior, accuracy = model["abuse"]
    assert abs(prior[quality.GOOD] - truth.mean()) < 0.02
    for j, at in zip(range(4), (13, 14, 15, 16), strict=True):
        assert np.allclose(accuracy[j], right[at], atol=0.04)
    said = quality.soundness(rows, model) >= 0.5
    single = ~(rows == quality.BAD).any(axis=1)
    assert (said == truth).mean() > 0.99 > 0.9 > (single == truth).mean()


def test_copies_count_once(spark):
    """A thousand copies of one toxic text make none of its words suspect."""
    rng = random.Random(2)
    words = [a + b + c + d for a in "bdk" for b in "aeiou" for c in "lmnrt" for d in "aeiou"]
    texts = [" ".join(rng.choices(words, k=60)) for _ in range(300)]
    own = "only here stands vorpal snicker " + texts[0]
    frame = docs(spark, texts + [own + f" {i}" for i in range(200)])
    labels = spark.createDataFrame([(i, 1, int(i >= 300)) for i in range(500)], "doc_id long, quality int, toxic int")
    found = quality.induced_lexicon(frame, labels)
    assert not found.strong and not found.wide


def test_pipeline(spark, sf):
    import corpus_pipeline as P

    table = spark.read.parquet(f"{sf}/documents.parquet")
    now = table
    for name, stage in P.STAGES[:-1]:
        after = stage(spark, now, sf).checkpoint()
        assert after.columns == table.columns
        if name == "near_duplicates":
            own = [r for r in now.orderBy("doc_id").collect()]
            _, top = pairs_by_brute([r.text for r in own], 5, 80)
            assert sorted(r.doc_id for r in after.collect()) == [own[i].doc_id for i in sorted(set(top))]
        if name == "secrets":
            assert after.count() == now.count() and all(not plain_spans(r.text or "") and r.n_chars == len(r.text) for r in after.collect() if r.text)
        now = after
    pieces = P.run(spark, sf)
    assert pieces.select("doc_id").distinct().exceptAll(now.select("doc_id").distinct()).count() == 0
