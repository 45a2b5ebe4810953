"""Each text operator against a plain version, on the small tables and on odd rows."""

import hashlib
import random
import re
import zlib
from collections import Counter, defaultdict

import numpy as np
import pytest
from pyspark.sql import functions as F

from treebasin.llm import decontamination, exact_dedup, html_extraction, line_dedup, mixing, sharding, simhash_trie, substring_dedup, token_counts, toxicity

WORD = re.compile(r"[^\x20\x09-\x0D]+")


def sha(b):
    return hashlib.sha256(b).hexdigest()


def texts(df):
    return [(r.doc_id, r.text) for r in df.select("doc_id", "text").collect()]


# 1 -------------------------------------------------------------------------------------------------------------
def test_banded_distance_equals_plain():
    random.seed(1)
    for _ in range(4000):
        a = "".join(random.choices("abc", k=random.randint(0, 12)))
        b = list(a)
        for _ in range(random.randint(0, 4)):
            i = random.randint(0, len(b))
            b[i : i + random.randint(0, 1)] = random.choice(["", "a", "b", "c"])
        b = "".join(b)
        for k in (1, 2, 3):
            assert line_dedup.within_edits(a, b, k) == (line_dedup.edit_distance(a, b) <= k)


def _lines_plain(rows, bands):
    found = [(d, i, x) for d, t in rows for i, x in enumerate((t or "").split("\n")) if x]
    uniq = sorted({x for _, _, x in found})
    links = defaultdict(set)
    long_ = sorted(uniq, key=len)
    for i, a in enumerate(long_):
        edits = max((e for start, e in bands if len(a) >= start), default=0)
        counts = Counter(a)
        for b in long_[i + 1 :] if edits else ():
            if len(b) - len(a) > edits:
                break
            if (Counter(b) - counts).total() <= edits and line_dedup.edit_distance(a, b) <= edits:
                links[a].add(b)
                links[b].add(a)
    cls = {}
    for x in uniq:
        if x in cls:
            continue
        todo = [x]
        while todo:
            y = todo.pop()
            if y not in cls:
                cls[y] = x
                todo += links[y]
    first = {}
    for d, i, x in sorted(found, key=lambda r: (r[0] is not None, r[0] or 0, r[1])):
        first.setdefault(cls[x], (d, i))
    return Counter((d, i, *first[cls[x]], len(links[x]), (d, i) == first[cls[x]]) for d, i, x in found)


def test_lines(spark, docs, odd, none):
    r = random.Random(12)
    letters = "abcdefgh "
    rows = []
    for i, n in enumerate([5, 6, 7, 14, 15, 16, 17, 40, 198, 199, 200, 201, 202, 203, 300] * 2):
        base = "".join(r.choices(letters, k=n))
        near = []
        for edits in (1, 2, 3, 4):
            x = list(base)
            for _ in range(edits):
                k = r.randrange(len(x))
                x[k : k + r.randrange(2)] = r.choice(["", "z", "q"])
            near.append("".join(x))
        rows.append((900 + i, "\n".join([base, *near])))
    extra = spark.createDataFrame(rows, "doc_id long, text string")
    short = docs.where("length(text) < 1500").select("doc_id", "text")
    for df in (short.unionByName(extra), odd.where("doc_id is null or doc_id not in (6, 7)")):
        got = Counter(tuple(r) for r in line_dedup.line_dedup(df).collect())
        assert got == _lines_plain(texts(df), line_dedup.BANDS)
    whole = line_dedup.line_dedup(odd)
    assert whole.count() == sum(bool(x) for _, t in texts(odd) for x in (t or "").split("\n"))
    assert line_dedup.line_dedup(none).count() == 0


# 2 -------------------------------------------------------------------------------------------------------------
def _repeats_plain(rows, window):
    low, worded = {}, [(d, [w.encode() for w in WORD.findall(t or "")]) for d, t in rows]
    for d, w in worded:
        for i in range(len(w) - window + 1):
            if d is not None:
                k = tuple(w[i : i + window])
                low[k] = min(low.get(k, d), d)
    out = []
    for d, w in worded:
        gone = [False] * len(w)
        for i in range(len(w) - window + 1):
            if d is not None and low[tuple(w[i : i + window])] < d:
                gone[i : i + window] = [True] * window
        out.append((d, len(w), sum(gone), sha(b" ".join(x for x, g in zip(w, gone, strict=True) if not g))))
    return Counter(out)


@pytest.mark.parametrize("window", [50, 7])
def test_repeated_passages(docs, odd, none, window):
    for df in (docs, odd):
        got = substring_dedup.remove_repeats(df, window=window).select("doc_id", "n_words", "n_removed", F.sha2("kept", 256))
        assert Counter(map(tuple, got.collect())) == _repeats_plain(texts(df), window)
    assert substring_dedup.remove_repeats(none).count() == 0


# 3 -------------------------------------------------------------------------------------------------------------
def _index_words(t):
    return [w for w in re.split(r"[\x00-\x2F\x3A-\x60\x7B-\x7F]+", re.sub("[A-Z]", lambda m: m[0].lower(), t or "")) if w]


def _leaks_plain(rows, items, size=10):
    wins = defaultdict(set)
    for i, t in items:
        w = _index_words(t)
        n = min(size, len(w))
        for s in range(len(w) - n + 1) if n else ():
            wins[tuple(w[s : s + n])].add(i)
    out = []
    for d, t in rows:
        w, hit, ids = _index_words(t), set(), set()
        for n in {len(k) for k in wins}:
            for s in range(len(w) - n + 1):
                if (k := tuple(w[s : s + n])) in wins:
                    hit |= set(range(s, s + n))
                    ids |= {str(i) for i in wins[k] if i is not None}
        out.append((d, len(w), len(hit), len(ids), ",".join(sorted(ids)), bool(hit)))
    return Counter(out)


def test_benchmark_leaks(spark, docs, odd, none, sf):
    items = spark.read.parquet(f"{sf}/benchmark.parquet")
    few = spark.createDataFrame([(1, "Alpha, beta"), (2, None), (3, ""), (None, "x"), (4, " ".join(f"shared{i}" for i in range(20, 45))), (5, "a a a a a a a a a a a"), (1, "Alpha, beta")], "item_id long, text string")
    for df, it in ((docs, items), (odd.dropDuplicates(["doc_id", "text"]), few)):
        got = decontamination.decontaminate(df, it).select("doc_id", "n_words", "n_hit", "n_items", F.array_join("items", ","), "contaminated")
        assert Counter(map(tuple, got.collect())) == _leaks_plain(texts(df), [(r.item_id, r.text) for r in it.collect()])
    assert decontamination.decontaminate(none, few).count() == 0
    assert decontamination.decontaminate(docs, few.where("false")).where("contaminated").count() == 0


def _near_plain(rows, items, size=10, slack=20, lists=3):
    """Pairs for which some window has its rarest words within ``slack`` of where an alignment of the rarest one expects them."""
    worded, freq = [(d, _index_words(t)) for d, t in rows], Counter()
    for _, w in worded:
        freq.update(w)
    out = set()
    for i, t in items:
        w = _index_words(t)
        for s in range(max(1, len(w) - size + 1)) if w else ():
            rare = sorted((freq[x], x.encode(), p) for p, x in enumerate(w[s : s + size], s))[:lists]
            for d, words in worded:
                spots = defaultdict(list)
                for k, x in enumerate(words):
                    spots[x.encode()].append(k)
                if any(all(any(abs(q - (a - rare[0][2] + p)) <= slack for q in spots[x]) for _, x, p in rare[1:]) for a in spots[rare[0][1]]):
                    out.add((d, i))
    return out


def test_proximity(spark, docs, odd, sf, monkeypatch):
    df = spark.createDataFrame([(1, "red green blue far far far"), (2, "blue x red y green"), (3, "red " + "pad " * 30 + "green blue"), (4, "pad " * 250 + "blue green red")], "doc_id long, text string")
    it = spark.createDataFrame([(7, "green blue red"), (8, "lone")], "item_id long, text string")
    assert {tuple(r) for r in decontamination.matches(df, it)[2].collect()} == _near_plain(texts(df), [(7, "green blue red"), (8, "lone")]) == {(1, 7), (2, 7), (4, 7)}
    items = spark.read.parquet(f"{sf}/benchmark.parquet")
    want = _near_plain(texts(docs), [(r.item_id, r.text) for r in items.collect()])
    assert {tuple(r) for r in decontamination.matches(docs, items)[2].collect()} == want
    whole = {tuple(map(str, r)) for r in decontamination.decontaminate(docs, items).collect()}
    monkeypatch.setattr(decontamination, "BROADCAST_ROWS", 0)  # a test set of any size changes nothing
    assert {tuple(map(str, r)) for r in decontamination.decontaminate(docs, items).collect()} == whole


# 4 -------------------------------------------------------------------------------------------------------------
def test_shards(spark, docs, odd, none, tmp_path):
    for df, sizes in ((docs, (1 << 24, 40_000)), (odd, (40_000,))):
        for size in sizes:
            out = sharding.shard_records(df, 8, bucket_bytes=size)
            rows = out.select("doc_id", "text", "shard", "slot").collect()
            assert Counter((r.doc_id, r.text) for r in rows) == Counter(texts(df))
            by = defaultdict(list)
            for r in rows:
                by[r.shard].append(r.slot)
            assert all(sorted(s) == list(range(len(s))) for s in by.values())
            assert {r.shard for r in rows} <= set(range(8))
    again = {(r.doc_id, r.slot) for r in sharding.shard_records(docs.repartition(3), 8).collect()}
    assert again == {(r.doc_id, r.slot) for r in sharding.shard_records(docs, 8).collect()}
    grown = docs.select("doc_id", sharding.shard_of(F.col("doc_id"), 8).alias("a"), sharding.shard_of(F.col("doc_id"), 9).alias("b"))
    assert grown.where("a <> b and b <> 8").count() == 0 and grown.where("b = 8").count() > 0
    order = [r.doc_id for r in sharding.shard_records(docs, 1).orderBy("slot").collect()]
    assert order != sorted(order)
    back = sharding.write_shards(sharding.shard_records(docs, 4, bucket_bytes=40_000), str(tmp_path / "s"))
    assert Counter(map(tuple, back.select(*docs.columns).collect())) == Counter(map(tuple, docs.collect()))
    assert sharding.write_shards(sharding.shard_records(none, 4), str(tmp_path / "n")).count() == 0
    assert sharding.shard_records(none, 8).count() == 0


# 5 -------------------------------------------------------------------------------------------------------------
def _share(budget, kids):
    """{name: (w, cap)} by filling again and again."""
    got, open_, rest = {}, {k: v for k, v in kids.items() if v[0] > 0}, min(budget, sum(c for w, c in kids.values() if w > 0))
    while True:
        full = [k for k, (w, c) in open_.items() if c * sum(x for x, _ in open_.values()) <= rest * w]
        if not full:
            break
        for k in full:
            got[k] = open_.pop(k)[1]
            rest -= got[k]
    total = sum(w for w, _ in open_.values())
    for k, (w, _) in open_.items():
        got[k] = rest * w // total
    short = rest - sum(got[k] for k in open_)
    for k in sorted(open_)[:short]:
        got[k] += 1
    return {k: got.get(k, 0) for k in kids}


def test_budgets_fill_siblings_before_ancestors(spark):
    leaves = {("a", "en", "s1"): 100, ("a", "en", "s2"): 1000, ("a", "fr", "s3"): 10, ("b", "en", "s4"): 500, ("b", "de", "s5"): 0, ("c", "en", "s6"): 3}
    df = spark.createDataFrame([(*k, v) for k, v in leaves.items()], "domain string, lang string, source string, tokens long")
    weights = {"domain": {"a": 5, "b": 3}, "lang": {"fr": 4}, "source": {"s1": 9}}
    for total in (1, 700, 10_000):
        got = {(r.domain, r.lang, r.source): r.budget for r in mixing.leaf_budgets(df, total, weights, 1).collect()}
        caps = lambda p: sum(v for k, v in leaves.items() if k[: len(p)] == p)
        want = {}
        for d, b in _share(total, {d: (weights["domain"].get(d, 1), caps((d,))) for d in "abc"}).items():
            for la, bl in _share(b, {k[1]: (weights["lang"].get(k[1], 1), caps((d, k[1]))) for k in leaves if k[0] == d}).items():
                for s, bs in _share(bl, {k[2]: (weights["source"].get(k[2], 1), v) for k, v in leaves.items() if k[:2] == (d, la)}).items():
                    want[d, la, s] = bs
        assert got == want and sum(got.values()) == min(total, sum(leaves.values()))


def test_mix(docs, odd, none):
    domain = F.substring("source", -1, 1)
    for df, share, epochs in ((docs, 0.5, 1), (odd, 1.7, 3)):
        rows = mixing.mix(df, domain, share=share, max_epochs=epochs).collect()
        assert Counter(r.doc_id for r in rows) == Counter(d for d, _ in texts(df))
        total = sum(r.tokens for r in rows)
        assert sum(r.copies * r.tokens + r.part_tokens for r in rows) == min(int(total * share), total * epochs)
        cut = Counter((r.domain, r.lang, r.source) for r in rows if 0 < r.part_tokens < r.tokens)
        assert all(n == 1 for n in cut.values())
    plan = mixing.mix(docs, domain, share=0.6)
    out = mixing.mixed_documents(docs, plan)
    assert out.columns == docs.columns
    assert sum(len(WORD.findall(t or "")) for _, t in texts(out)) == sum(r.copies * r.tokens + r.part_tokens for r in plan.collect())
    assert mixing.mix(none, domain, share=0.5).count() == 0


# 6 -------------------------------------------------------------------------------------------------------------
def _greedy(word, tokens, longest=None):
    n = at = 0
    longest = longest or max(map(len, tokens))
    while at < len(word):
        at += next((k for k in range(min(longest, len(word) - at), 0, -1) if word[at : at + k] in tokens), 1)
        n += 1
    return n


def test_automaton_equals_greedy_matching():
    random.seed(2)
    for trial in range(300):
        tokens = {bytes(random.choices(b"abc", k=random.randint(1, 5))) for _ in range(random.randint(1, 14))}
        if trial % 2:
            tokens |= {b"a", b"b", b"c"}
        a = token_counts.Automaton(tuple(sorted(tokens)))
        for _ in range(40):
            word = bytes(random.choices(b"abcd" if trial % 3 == 0 else b"abc", k=random.randint(0, 14)))
            assert a.count(word) == _greedy(word, tokens), (tokens, word)


def test_token_counts(docs, odd, none):
    tokens = token_counts.read_vocabulary()
    known, longest = set(tokens), max(map(len, tokens))
    for df in (docs, odd):
        count = lambda x: _greedy(b" " + x, known, longest)
        want = Counter((d, len(w := (t or "").encode().split()), sum(map(count, w))) for d, t in texts(df))
        got = Counter(map(tuple, token_counts.token_counts(df, tokens).collect()))
        assert got == want
    assert token_counts.token_counts(none, tokens).count() == 0


# 7 -------------------------------------------------------------------------------------------------------------
def _ssk(s, t, n, lam):
    from itertools import combinations

    total = 0.0
    for i in combinations(range(len(s)), n):
        for j in combinations(range(len(t)), n):
            if all(s[a] == t[b] for a, b in zip(i, j, strict=True)):
                total += lam ** (i[-1] - i[0] + 1 + j[-1] - j[0] + 1)
    return total


def test_kernel_equals_its_definition():
    for a, b in (("idiot", "id.iot"), ("clown", "crown"), ("abab", "baba"), ("x", "xyz")):
        got = toxicity.subsequence_kernel(toxicity._codes([a], 9), toxicity._codes([b], 9), 3, 0.7)[0]
        assert abs(got - _ssk([1, *map(ord, a)], [1, *map(ord, b)], 3, 0.7)) < 1e-4


def test_gaps_and_inserted_characters_are_tolerated():
    marks = toxicity.Landmarks(["worthless", "pathetic"])
    w, z, v = marks.similarity(["worthless", "wo-rthless", "wworthlesss", "weather", "pa.thetic"])
    best = {(a, b): c for a, b, c in zip(w.tolist(), z.tolist(), v.tolist(), strict=True)}
    assert best[0, 0] > 0.99 and best[1, 0] > 0.2 and best[2, 0] > 0.2 and best[4, 1] > 0.2 and best.get((3, 0), 0) < 0.05
    assert toxicity.pieces("You i d i o t! (stupid), ...") == ["you", "idiot", "stupid"]
    long_ = "x" * 30 + "worthless" + "y" * 30
    assert any("worthless" in p for p in toxicity.pieces(long_))


def test_held_out_labels(spark, odd, none):
    sf = "/root/testdata/sf0.1"
    docs, labels = spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/labels.parquet")
    held = F.crc32(F.col("doc_id").cast("string")) % 3 == 1
    assert zlib.crc32(b"17") % 3 == spark.range(1).select(F.crc32(F.lit("17")) % 3).first()[0]
    model = toxicity.train(docs, labels.where(~held))
    out = toxicity.score(docs.join(labels.where(held), "doc_id"), model).join(labels, "doc_id").toPandas()
    pred, true = out["score"] >= 0.7, out["toxic"] == 1
    assert (pred & true).sum() / pred.sum() > 0.9 and (pred & true).sum() / true.sum() > 0.7
    scored = toxicity.score(odd, model).collect()
    assert len(scored) == odd.count() and all(0 <= r.score <= 1 for r in scored)
    assert toxicity.score(none, model).count() == 0
    flat = toxicity.train(docs, labels.where("false"))
    assert {r.score for r in toxicity.score(odd, flat).collect()} == {0.0}


# 8 -------------------------------------------------------------------------------------------------------------
def test_exact_copies(docs, odd, none):
    for df in (docs, odd):
        rows = texts(df)
        groups = defaultdict(list)
        for d, t in rows:
            groups[t or ""].append(d)
        want = []
        for d, t in rows:
            ids = groups[t or ""]
            keep = max((i for i in ids if i is not None), default=None)
            want.append((d, keep, len(ids), d == keep, sha((t or "").encode())))
        assert Counter(map(tuple, exact_dedup.exact_dedup(df, digest_all=True).collect())) == Counter(want)
        part = exact_dedup.exact_dedup(df).collect()
        assert Counter(tuple(r)[:4] for r in part) == Counter(w[:4] for w in want)
    assert exact_dedup.exact_dedup(none).count() == 0


# 9 -------------------------------------------------------------------------------------------------------------
PAGE = """<!DOCTYPE html><html><head><title>T</title><style>p{x}</style></head><body class="page"><header><h1>Site</h1></header><nav><ul><li>Home</li></ul></nav>
<div class="cookie-notice">We use cookies</div><article><header><h1>Title &amp; more</h1><p>by me</p></header><p><b>One
two<br>three &#233;&nbsp;x<p>Second <a href="a>b">link</a>.<script>var a="</p>";</script><form><input>Ask</form><aside>Side</aside><ul><li>i1<li>i2</ul>
<div id="comments"><p>First!</p></div></article><footer>&copy; x</footer>"""


def test_blocks():
    got = [t for p, t in html_extraction.blocks(PAGE) if p == html_extraction.ARTICLE]
    assert got == ["Title & more", "One two three é x", "Second link.", "i1", "i2"]
    assert html_extraction.blocks(None) == [] and html_extraction.blocks("<p") == [(2, "<p")]
    assert html_extraction.blocks("a < b <p hidden>no</p><p>yes") == [(2, "a < b"), (3, "no"), (2, "yes")]
    assert [t for p, t in html_extraction.blocks(PAGE) if p == html_extraction.MARKED_OFF] == ["Site", "Home", "We use cookies", "by me", "Ask", "Side", "First!", "© x"]
    assert html_extraction.blocks("<script>only") == []


def test_pages_of_the_tables(spark, sf):
    import html

    pages = spark.read.parquet(f"{sf}/pages.parquet").withColumn("text", F.lit("clash")).withColumn("host", F.lit(1))
    got = {r.page_id: r for r in html_extraction.extract_main_text(pages).collect()}
    for r in pages.collect():
        inner = re.search(r"<article>(.*?)</article>", r.html, re.S)[1].replace("<b>", "").replace("<br>", " ")
        want = "\n\n".join(x for b in re.split(r"</?(?:p|h1)>", inner) if (x := " ".join(html.unescape(b).split())))
        assert got[r.page_id].text == want and got[r.page_id].n_chars == len(want)


def test_suffix_array_grams():
    random.seed(4)
    streams = [np.array([random.randint(1, 3) for _ in range(random.randint(0, 30))], np.uint64) for _ in range(12)]
    at, cls, owner = html_extraction.repeated_grams(streams, 4)
    offset = np.cumsum([0] + [len(s) + 1 for s in streams])
    grams = {}
    for a, c, o in zip(at.tolist(), cls.tolist(), owner.tolist(), strict=True):
        g = tuple(streams[o][a - offset[o] : a - offset[o] + 4].tolist())
        assert len(g) == 4 and grams.setdefault(g, c) == c
    assert len(set(grams.values())) == len(grams)
    assert len(at) == sum(max(0, len(s) - 3) for s in streams)


def _extract_plain(rows, size=8, least=3):
    """Runs counted one by one; what is covered leaves word by word."""
    pages, where, out_of = [], defaultdict(set), defaultdict(set)
    for k, (page_id, url, page) in enumerate(rows):
        m = re.match(html_extraction.HOST, url or "")
        open_, texts, rest = html_extraction._main(page)
        host = m[1].lower() if m else ""
        pages.append((page_id, url, host, open_, texts))
        for part, outside in ((texts, False), (rest, True)):
            words = " ".join(part).split()
            for i in range(len(words) - size + 1):
                where[host, tuple(words[i : i + size])].add(k)
                if outside:
                    out_of[host, tuple(words[i : i + size])].add(k)
    made = []
    for page_id, url, host, open_, texts in pages:
        words = [(b, w) for b, t in enumerate(texts) for w in t.split()]
        every, own = set(), set()
        for i in range(len(words) - size + 1):
            run = host, tuple(w for _, w in words[i : i + size])
            if len((where if open_ else out_of)[run]) >= least:
                every |= set(range(i, i + size))
                if words[i][0] == words[i + size - 1][0]:
                    own |= set(range(i, i + size))
        kept = []
        for b, t in enumerate(texts):
            at = [i for i, (c, _) in enumerate(words) if c == b]
            left = "" if every >= set(at) else " ".join(words[i][1] for i in at if i not in own)
            if left:
                kept.append(left if own & set(at) else t)
        made.append((page_id, url, "\n\n".join(kept)))
    return Counter(made)


@pytest.mark.parametrize("exact", [1 << 20, 0])
def test_repeats_of_a_host_leave(spark, monkeypatch, exact):
    monkeypatch.setattr(html_extraction, "EXACT_RUNS", exact)
    bar = "Home News Sport Weather Travel Shop About Contact"
    share = "please share this page with all your good friends and family today"
    same = "one paragraph that several articles of this host have word for word in common"
    rows = [(i, f"http://h.x/{i}", f"<div>{bar}</div><div>story {i} of {i * 7} things and more</div>") for i in range(30)]
    rows += [(100, "http://other.y/", f"<div>{bar}</div>"), (101, None, None), (102, "odd", ""), (103, "http://h.x/z", None)]
    rows += [(200 + i, f"https://H.x/a{i}", f"<nav><p>{share}</p></nav><article><p>{same}</p><p>news {i} first {share} news {i} last</p></article>") for i in range(5)]
    rows += [(300 + i, "http://two.z/", f"<div>{bar} on exactly two pages</div><div>own {i}</div>") for i in range(2)]
    rows += [(100, "http://other.y/", f"<div>{bar}</div>")]
    df = spark.createDataFrame(rows, "page_id long, url string, html string")
    want = _extract_plain(rows)
    for group_bytes in (html_extraction.GROUP_BYTES, 600):
        got = html_extraction.extract_main_text(df, group_bytes=group_bytes).collect()
        assert Counter((r.page_id, r.url, r.text) for r in got) == want and all(r.n_chars == len(r.text) for r in got)
    a = {r.page_id: r.text for r in got}
    assert a[5] == "story 5 of 35 things and more" and a[100] == bar and a[101] == a[102] == a[103] == ""
    assert a[201] == same + "\n\nnews 1 first news 1 last" and a[300] == bar + " on exactly two pages\n\nown 0"
    assert html_extraction.extract_main_text(df.where("false")).count() == 0


@pytest.mark.parametrize("exact", [1 << 20, 0])
def test_all_pages_go_through_the_suffix_arrays(spark, sf, monkeypatch, exact):
    monkeypatch.setattr(html_extraction, "EXACT_RUNS", exact)
    pages = spark.read.parquet(f"{sf}/pages.parquet").withColumn("url", F.lit("http://one.host/"))
    rows = [(r.page_id, r.url, r.html) for r in pages.collect()]
    got = Counter((r.page_id, r.url, r.text) for r in html_extraction.extract_main_text(pages, size=2, min_pages=2, group_bytes=20_000).collect())
    assert got == _extract_plain(rows, 2, 2) and got != _extract_plain(rows)


# 10 ------------------------------------------------------------------------------------------------------------
def _components_plain(prints):
    ids = sorted(prints, key=lambda i: i)
    low = {}
    uniq = sorted(set(prints.values()))
    near = {a: [b for b in uniq if (a ^ b).bit_count() <= 3] for a in uniq}
    for i in ids:
        if prints[i] in low:
            continue
        todo = [prints[i]]
        while todo:
            f = todo.pop()
            if f not in low:
                low[f] = i
                todo += near[f]
    return {i: low[f] for i, f in prints.items()}


def test_fingerprints(docs, odd, none):
    from xxhash import xxh64_intdigest

    for df in (docs, odd):
        want = []
        for d, t in texts(df):
            w = WORD.findall(re.sub("[A-Z]", lambda m: m[0].lower(), t or ""))
            hs = [xxh64_intdigest(s.encode(), 42) for s in ([" ".join(w[i : i + 3]) for i in range(len(w) - 2)] or [" ".join(w)])] if w else []
            want.append((d, sum(1 << b for b in range(64) if sum(h >> b & 1 for h in hs) * 2 > len(hs))))
        got = simhash_trie.simhash_components(df).collect()
        assert Counter((r.doc_id, int(r.fingerprint, 16)) for r in got) == Counter(want)
        if df is docs:
            comps = _components_plain(dict(want))
            assert {r.doc_id: r.component_id for r in got} == comps
    assert simhash_trie.simhash_components(none).count() == 0


def test_trie_links_equal_all_pairs(spark):
    rng = np.random.default_rng(7)
    centre = rng.integers(0, 1 << 63, 12, dtype=np.uint64)
    prints = set(rng.integers(0, 1 << 63, 400, dtype=np.uint64).tolist())
    for c in centre.tolist():
        for _ in range(40):
            prints.add(c ^ sum(1 << int(b) for b in rng.choice(64, rng.integers(0, 6), replace=False)))
    ids = {i: f for i, f in enumerate(sorted(prints, key=lambda x: hash(x) % 1009))}
    df = spark.createDataFrame([(i, f - (1 << 64) if f >> 63 else f) for i, f in ids.items()], "node long, fp long")
    from treebasin.operators.components import connected_components

    got = {r.node: r.component for r in connected_components(simhash_trie.near_links(df)).collect()}
    assert {i: got.get(i, i) for i in ids} == _components_plain(ids)
