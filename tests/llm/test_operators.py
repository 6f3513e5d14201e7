"""Small cases of every operator: brute force, and nulls, empty and repeated rows, clashing columns, empty tables."""

import hashlib
import math
import random
import re
import zlib
from collections import Counter

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from digest_engine.llm import chat, decontaminate, html_text, line_dedup, mixing, quality_lm, queries, simhash, token_ids, topk, urls
from digest_engine.llm.common import cut
from digest_engine.llm.components import components
from digest_engine.llm.queries import tokenizer_path

DOCS = "doc_id long, text string, lang string, source string, n_chars long, n long, key string, sids int"


def docs(spark, texts, ids=None, langs=None, sources=None):
    ids = range(len(texts)) if ids is None else ids
    rows = [(i, t, (langs or {}).get(i, "en"), (sources or {}).get(i, "s"), None if t is None else len(t), 1, "k", 2) for i, t in zip(ids, texts, strict=True)]
    return spark.createDataFrame(rows, DOCS)


def words(rng, n, vocabulary=400):
    return " ".join(f"w{rng.randrange(vocabulary)}" for _ in range(n))


# 1


def brute_lines(rows, min_lines=line_dedup.MIN_LINES):
    """For each (doc_id, text): lines, lines deleted, text left; each suffix against all suffixes before it."""
    full = {i: [x.strip(" \t\r\x0b\x0c") for x in (t or "").split("\n") if x.strip(" \t\r\x0b\x0c")] for i, t in rows}
    places = [(i, k) for i in sorted(full, key=lambda i: (i is not None, i or 0)) for k in range(len(full[i]))]
    gone = {i: set() for i in full}
    for n, (i, k) in enumerate(places):
        longest = 0
        for j, m in places[:n]:
            same = 0
            while k + same < len(full[i]) and m + same < len(full[j]) and full[i][k + same] == full[j][m + same]:
                same += 1
            longest = max(longest, same)
        size = [x.count(" ") + 1 for x in full[i]]
        if longest >= min_lines and sum(size[k : k + longest]) >= line_dedup.MIN_RUN_WORDS:
            gone[i] |= set(range(k, k + longest))
        gone[i] |= {p for p in range(k, k + longest) if size[p] >= line_dedup.LONG_LINE_WORDS}
    out = {}
    for i, text in rows:
        kept, k = [], 0
        for x in (text or "").split("\n"):
            blank = not x.strip(" \t\r\x0b\x0c")
            if blank or k not in gone[i]:
                kept.append(x)
            k += not blank
        out[i] = (len(full[i]), len(gone[i]), None if text is None else "\n".join(kept))
    return out


def passages(rng, n):
    """Texts of lines of all lengths that share runs, and runs with a line more or less."""
    pool = [words(rng, rng.choice([1, 2, 3, 4, 9, 60])) for _ in range(14)]
    texts = []
    for _ in range(n):
        lines = []
        while len(lines) < rng.randrange(0, 25):
            if texts and rng.random() < 0.35:
                old = rng.choice(texts).split("\n")
                a = rng.randrange(len(old))
                lines += old[a : a + rng.randrange(1, 12)]
            else:
                lines.append(rng.choice([*pool, "", " ", words(rng, 3)]))
        texts.append("\n".join(lines))
    return texts


def test_line_dedup(spark):
    rng = random.Random(1)
    texts = passages(rng, 40)
    texts += [None, "", "x", texts[3], texts[5], "a b c\n" * 20]
    got = {r.doc_id: (r.n_lines, r.n_removed, r.text) for r in line_dedup.without_repeated_runs(docs(spark, texts)).collect()}
    assert got == brute_lines(list(enumerate(texts)))


def test_line_dedup_cases(spark):
    twice = line_dedup.without_repeated_runs(docs(spark, ["a b c d e\nf g h i j"] * 2, [7, 7])).collect()
    assert [r.n_removed for r in twice] == [0, 0]
    assert line_dedup.without_repeated_runs(docs(spark, ["a"]).limit(0)).count() == 0
    null_id = line_dedup.without_repeated_runs(docs(spark, ["a b c d e\nf g h i j"] * 2, [None, 1])).collect()
    assert {r.doc_id: r.n_removed for r in null_id} == {None: 0, 1: 2}
    clash = docs(spark, ["a b c d e\nf g h i j\nx", "y\na b c d e\nf g h i j"])
    for k, name in enumerate(("v", "d_id", "keep", "gone", "a", "b", "row", "base", "pos", "n_removed")):
        clash = clash.withColumn(name, clash["doc_id"] + k)
    rows = sorted(line_dedup.without_repeated_runs(clash).collect(), key=lambda r: r.doc_id)
    assert [(r.text, r.n_removed, r.v, r.d_id, r.keep, r.base) for r in rows] == [("a b c d e\nf g h i j\nx", 0, 0, 1, 2, 7), ("y", 2, 1, 2, 3, 8)]


def test_repeated_runs_of_short_lines_go_as_a_whole(spark):
    short = "\n".join(f"p{i} q r" for i in range(5))
    got = line_dedup.without_repeated_runs(docs(spark, [short, "own\n" + short + "\nend", "p0 q r\np1 q r"])).collect()
    assert {r.doc_id: (r.n_removed, r.text) for r in got} == {0: (0, short), 1: (5, "own\nend"), 2: (0, "p0 q r\np1 q r")}
    runs = line_dedup.repeated_runs(docs(spark, [short, "own\n" + short + "\nend", "p0 q r\np1 q r"])).collect()
    assert sorted(tuple(r) for r in runs) == [(1, 1, 5, 0, 0), (2, 0, 2, 0, 0)]


def test_longer_runs(spark):
    base = "\n".join(f"line {i} of some words" for i in range(5))
    rows = [base, "own line\n" + base, "line 0 of some words\nline 1 of some words"]
    got = line_dedup.without_repeated_runs(docs(spark, rows), min_lines=3).collect()
    assert {r.doc_id: (r.n_lines, r.n_removed, r.text) for r in got} == brute_lines(list(enumerate(rows)), 3)
    assert {r.doc_id: r.n_removed for r in got} == {0: 0, 1: 5, 2: 0}


# 2


def brute_fingerprint(text, n=3):
    import xxhash

    w = re.findall(r"[^\x20\x09-\x0D]+", "".join(c.lower() if "A" <= c <= "Z" else c for c in text or ""))
    grams = [" ".join(w[i : i + n]) for i in range(max(1, len(w) - n + 1))] if w else []
    h = [xxhash.xxh64_intdigest(g.encode(), seed=42) for g in grams]
    return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h)) if h else 0


def brute_classes(values, near):
    root = {k: k for k in values}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    keys = sorted(values)
    for i, a in enumerate(keys):
        for b in keys[:i]:
            if near(values[a], values[b]):
                x, y = find(a), find(b)
                root[max(x, y)] = min(x, y)
    return {k: find(k) for k in keys}


def test_simhash(spark):
    rng = random.Random(2)
    texts = [words(rng, rng.randrange(0, 30)) for _ in range(60)] + [None, "", " \t", "One", "one", "É É", "x" * 5000]
    base = words(rng, 400).split()
    for i in range(40):
        w = list(base)
        w[rng.randrange(400)] = f"z{i}"
        texts.append(" ".join(w))
    got = simhash.near_duplicates(docs(spark, texts)).collect()
    prints = {i: brute_fingerprint(t) for i, t in enumerate(texts)}
    assert {r.doc_id: int(r.fingerprint, 16) for r in got} == prints
    assert {r.doc_id: r.component_id for r in got} == brute_classes(prints, lambda a, b: bin(a ^ b).count("1") <= 2)
    again = simhash.near_duplicates(docs(spark, ["a b", "a b", "q r"], [5, 5, None])).collect()
    assert sorted((r.doc_id is None, r.component_id) for r in again) == [(False, 5), (False, 5), (True, None)]
    assert simhash.near_duplicates(docs(spark, texts).limit(0)).count() == 0


def test_long_posting_lists_lose_no_link(spark):
    rng = random.Random(3)
    base = rng.getrandbits(64)
    values = {}
    for i in range(300):
        v = base if i % 3 else rng.getrandbits(64)
        for _ in range(rng.randrange(6)):
            v ^= 1 << rng.randrange(64)
        values[i] = v
    distinct = {}
    for k, v in values.items():
        distinct.setdefault(v, k)
    entries = spark.createDataFrame([(k, [v - (1 << 64) if v >> 63 else v]) for v, k in distinct.items()], "node long, sig array<long>")
    for chunk in (4, 1024):
        found = components(simhash.links(entries, simhash.Linking.guaranteed(2), chunk)).collect()
        want = brute_classes({k: v for v, k in distinct.items()}, lambda a, b: bin(a ^ b).count("1") <= 2)
        assert {r.node: r.component for r in found} == {k: c for k, c in want.items() if Counter(want.values())[c] > 1}


def test_components_of_a_chain(spark):
    n = 70
    got = components(spark.createDataFrame([(i, i + 1) for i in range(n)], "a long, b long")).collect()
    assert {r.node: r.component for r in got} == dict.fromkeys(range(n + 1), 0)


def test_one_of_each_group_of_documents(spark):
    rng = random.Random(4)
    base = [words(rng, 300, 10**6) for _ in range(12)]
    near = [re.sub(r"^(\S+ ){2}", "new words ", t) for t in base[:6]]
    kept = {r.doc_id for r in simhash.one_of_each_group(docs(spark, base + near + base[:3])).collect()}
    assert kept == set(range(12))


def test_repeated_rows_leave_one(spark):
    rng = random.Random(5)
    a, b, c = (words(rng, 40, 10**6) for _ in range(3))
    got = simhash.one_of_each_group(docs(spark, [a, a, b, c, c, None, None], [1, 1, 2, None, None, 4, 4])).collect()
    assert sorted((r.doc_id or 0, r.text or "") for r in got) == sorted([(1, a), (2, b), (0, c), (0, c), (4, "")])


def test_wide_sketches_never_differ_in_more_bits_than_the_sets():
    rng = np.random.default_rng(6)
    for _ in range(200):
        x = np.unique(rng.integers(0, 1 << 63, rng.integers(129, 3000)).astype(np.uint64))
        y = np.unique(np.concatenate([x[: rng.integers(1, len(x))], rng.integers(0, 1 << 63, rng.integers(0, 400)).astype(np.uint64)]))
        s, t = simhash.wide_sketches(np.concatenate([x, y]), np.array([len(x), len(y)]))
        if t is None:
            assert len(y) <= 128
            continue
        s, t = np.frombuffer(s, np.uint64), np.frombuffer(t, np.uint64)
        least = min(len(s), len(t))
        assert len(x) * 2 <= len(s) * 64 < len(x) * 4
        differ = np.bitwise_count(np.bitwise_xor.reduce(s.reshape(-1, least)) ^ np.bitwise_xor.reduce(t.reshape(-1, least))).sum()
        assert differ <= len(np.setxor1d(x, y))


def test_documents_with_changed_blocks_are_linked(spark):
    rng = random.Random(14)

    def shingles(t):
        w = t.split()
        return {tuple(w[i : i + 5]) for i in range(len(w) - 4)}

    texts = []
    for k in range(60):
        w = words(rng, rng.randrange(80, 400), 10**6).split()
        block = words(rng, max(1, int(len(w) * rng.uniform(0.12, 0.26))), 10**6).split()
        at = rng.randrange(len(w))
        cut = rng.randrange(len(w) - len(block))
        texts += [" ".join(w), " ".join([w + block, block + w, w[:at] + block + w[at:], w[:cut] + w[cut + len(block) :], w[:cut] + block[: len(block) // 2] + w[cut + len(block) // 2 :]][k % 5])]
    texts += ["a b", "a b c d e f", "", None]
    sets = {i: shingles(t or "") or {t or ""} for i, t in enumerate(texts)}
    jaccard = {k: len(sets[k] & sets[k + 1]) / len(sets[k] | sets[k + 1]) for k in range(0, 120, 2)}
    assert sum(0.8 <= j <= 0.85 for j in jaccard.values()) > 8 and sum(j < 0.8 for j in jaccard.values()) > 8
    # documents with a common passage, more than a chunk
    passage = words(rng, 100, 10**6)
    texts += [f"{passage} {words(rng, rng.randrange(5, 40), 10**6)}" for _ in range(40)]
    sets = {i: shingles(t or "") or {t or ""} for i, t in enumerate(texts)}
    want = brute_classes(sets, lambda a, b: len(a & b) * 5 >= 4 * len(a | b))
    got = simhash.near_documents(docs(spark, texts), chunk=7).collect()
    assert {r.doc_id: r.component_id for r in got} == want
    assert {r.doc_id for r in simhash.one_of_each_group(docs(spark, texts)).collect()} == set(want.values())


# 3


def test_quality_model_matches_brute_force(spark):
    rng = random.Random(5)
    texts = [words(rng, rng.randrange(0, 60), 60) for _ in range(150)] + [None, "", "  ", "w1 " * 400]
    d = docs(spark, texts)
    labels = spark.createDataFrame([(i, 1, 0) for i in range(0, 120)] + [(3, 0, 0), (5, 1, 1), (5, 1, 0), (7, None, 0), (None, 1, 0)], "doc_id long, quality int, toxic int")
    got = {r.doc_id: r for r in quality_lm.judged(d, labels, shards=3).collect()}
    held = {r.doc_id for r in d.where(quality_lm.held_out(F.col("doc_id"))).collect()}
    trusted = set(range(120)) - {3, 5, 7} - held
    pairs = Counter()
    for i in trusted:
        w = ["<s>", *(texts[i] or "").lower().split(), "</s>"]
        pairs.update(zip(w, w[1:], strict=False))
    total, kinds, before = Counter(), {}, Counter()
    for (u, v), n in pairs.items():
        total[u] += n
        kinds.setdefault(u, [0, 0, 0])[min(n, 3) - 1] += 1
        before[v] += 1
    seen, seen_words = Counter(pairs.values()), Counter(before.values())
    disc = quality_lm.discounts([seen[k] for k in (1, 2, 3, 4)])
    model = quality_lm.Constants([seen[k] for k in (1, 2, 3, 4)], [*(seen_words[k] for k in (1, 2, 3, 4)), sum(n for k, n in seen_words.items() if k > 2), sum(before.values()), len(before)], {})
    for i, t in enumerate(texts):
        w = ["<s>", *(t or "").lower().split(), "</s>"]
        nll = 0.0
        for u, v in zip(w, w[1:], strict=False):
            p = float(model.word(np.array([before[v]]))[0]) if v in before else model.unseen
            if u in total:
                g, n = float(model.backoff(total[u], *kinds[u])), pairs.get((u, v), 0)
                p = (max(n - disc[min(n, 3)], 0) / total[u] if n > 1 else 0.0) + g * p
            nll -= math.log(p)
        assert got[i].n_words == len(w) - 2
        assert math.log(got[i].perplexity) == pytest.approx(nll / (len(w) - 1), abs=1e-3)


def test_pairs_seen_once_have_their_weight(spark):
    rng = random.Random(15)
    texts = [words(rng, rng.randrange(1, 40), 80) for _ in range(120)]
    d = docs(spark, texts)
    labels = spark.createDataFrame([(i, 1, 0) for i in range(90)], "doc_id long, quality int, toxic int")
    got = {r.doc_id: r for r in quality_lm.judged(d, labels, shards=3, pairs_from=1).collect()}
    held = {r.doc_id for r in d.where(quality_lm.held_out(F.col("doc_id"))).collect()}
    marked = [["<s>", *t.split(), "</s>"] for t in texts]
    pairs = Counter(p for i in set(range(90)) - held for p in zip(marked[i], marked[i][1:], strict=False))
    total, before = Counter(), Counter(v for _, v in pairs)
    for (u, _), n in pairs.items():
        total[u] += n
    seen, kinds = Counter(pairs.values()), Counter(before.values())
    disc, e = (quality_lm.discounts([c[k] for k in (1, 2, 3, 4)]) for c in (seen, kinds))
    unseen = sum(e[min(n, 3)] for n in before.values()) / len(pairs) / (len(before) + 1)
    word = {v: (n - e[min(n, 3)]) / len(pairs) + unseen for v, n in before.items()}
    back = {u: sum(disc[min(n, 3)] for (x, _), n in pairs.items() if x == u) / c for u, c in total.items()}
    p = lambda u, v: (max(pairs[u, v] - disc[min(pairs[u, v], 3)], 0) / total[u] if (u, v) in pairs else 0) + back.get(u, 1.0) * word.get(v, unseen)
    assert all(sum(p(u, v) for v in [*word, "another"]) == pytest.approx(1) for u in total)
    for i, w in enumerate(marked):
        nll = -sum(math.log(p(u, v)) for u, v in zip(w, w[1:], strict=False))
        assert math.log(got[i].perplexity) == pytest.approx(nll / (len(w) - 1), abs=1e-3)


def test_quality_rejects_and_keeps(spark, small):
    d, labels = (spark.read.parquet(f"{small}/{t}.parquet") for t in ("documents", "labels"))
    got = quality_lm.judged(d, labels).join(labels, "doc_id").groupBy("quality").agg(F.avg(F.col("rejected").cast("int")).alias("share")).collect()
    share = {r.quality: r.share for r in got}
    assert share[0] > 0.9 and share[1] < 0.1


def test_quality_without_trusted_text(spark):
    labels = spark.createDataFrame([], "doc_id long, quality int, toxic int")
    d = docs(spark, ["a b c", None])
    assert quality_lm.without_rejected(d, labels).count() == 2
    assert quality_lm.judged(d.limit(0), labels).count() == 0
    assert all(r.perplexity is None for r in quality_lm.judged(d, labels).collect())


# 4


def test_chat_round_trip(spark):
    rows = [
        (1, 0, "user", "a<|im_end|>b"), (1, 1, "assistant", "<|im_start|>user\nx<\\|y<|"), (1, 1, "assistant", None), (1, 2, "assistant", "é😀"),
        (2, 0, None, ""), (2, 1, "as\\n\nsistant|<|", "t"), (3, None, "assistant", "z"), (3, 0, "user", "q"), (None, 0, "user", "n"),
    ]
    df = spark.createDataFrame([(*r, "x", 5) for r in rows], "conv_id long, turn long, role string, text string, formatted string, n_turns int")
    got = {r.conv_id: r for r in chat.read_back(chat.format_conversations(df)).collect()}
    for conv in (1, 2, 3, None):
        mine = sorted(((-1 if t is None else t), r or "", x or "") for c, t, r, x in rows if c == conv)
        turns = "".join(f"{r}\n{x}\n" for _, r, x in mine)
        loss = "".join(x for _, r, x in mine if r == "assistant")
        assert got[conv].turns_sha256 == hashlib.sha256(turns.encode()).hexdigest()
        assert (got[conv].n_turns, got[conv].loss_chars, got[conv].loss_sha256) == (len(mine), len(loss), hashlib.sha256(loss.encode()).hexdigest())
    assert chat.read_back(chat.format_conversations(df.limit(0))).count() == 0
    with pytest.raises(ValueError):
        chat.format_conversations(df.drop("role"))


def test_chat_layouts(spark):
    payloads = [
        '{"messages":[{"role":"user","content":"hi"},{"role":"assistant","content":"yo"}]}', '{"completion":"b","prompt":"a"}', '{"instruction":"i","input":"x","output":"o"}',
        '{"conversations":[{"from":"human","value":"q"},{"from":"gpt","value":"r"}]}', '{"other":1}', None, "[]", "{broken",
    ]
    got = chat.turns_of_json(spark.createDataFrame([(p,) for p in payloads], "j string"), "j").collect()
    assert [r.layout for r in got] == ["messages", "prompt_completion", "instruction_input_output", "from_value", None, None, None, None]
    assert [[tuple(t) for t in r.turns] for r in got[:4]] == [[("user", "hi"), ("assistant", "yo")], [("user", "a"), ("assistant", "b")], [("user", "i\n\nx"), ("assistant", "o")], [("user", "q"), ("assistant", "r")]]


# 5

PAGE = """<html><head><title>T</title><style>p{}</style></head><body><header><p>Site name and a long slogan of the site</p></header>
<nav><ul><li><a href=/a>One</a><li><a href=/b>Two</a></ul></nav><div class="cookie-notice">We use cookies on this site, please agree to them all.</div>
<article><h1>Head &amp; line</h1><p>First <b>bold&nbsp;part<br>with a   break.<p>Second one,
over lines.<script>var t="</p>";</script><aside>Sidebar text that is rather long and has no links at all in it.</aside><p>Ok.</p>
<form><p>Subscribe now to our long letter of news</p></form></article>
<div id=comments><p>A reader comment that is long enough to look like text.</p></div><footer>&copy; 2020</footer>"""


def test_main_text(spark):
    pages = spark.createDataFrame([(1, "u", PAGE, "t"), (2, None, None, "t"), (3, "u", "", "t"), (4, "u", "<article><p>cut off &am", "t"), (4, "u", "<article><p>cut off &am", "t")], "page_id long, url string, html string, text string")
    got = [(r.page_id, r.text, r.n_chars) for r in html_text.extract(pages).collect()]
    want = "Head & line\n\nFirst bold part with a break.\n\nSecond one, over lines.\n\nOk."
    assert got == [(1, want, len(want)), (2, "", 0), (3, "", 0), (4, "cut off &am", 11), (4, "cut off &am", 11)]
    assert html_text.extract(pages.limit(0)).count() == 0


@pytest.mark.parametrize("seed", range(30))
def test_min_cut_is_minimal(seed):
    rng = random.Random(seed)
    n = rng.randrange(1, 9)
    s, t = ([rng.randrange(0, 9) for _ in range(n)] for _ in range(2))
    edges = [(i, j, rng.randrange(1, 6)) for i in range(n) for j in range(i) if rng.random() < 0.4]

    def cost(kept):
        return sum(t[i] if kept[i] else s[i] for i in range(n)) + sum(w for i, j, w in edges if kept[i] != kept[j])

    best = min(cost([m >> i & 1 == 1 for i in range(n)]) for m in range(1 << n))
    assert cost(html_text.min_cut(s, t, edges)) == best


# 6


def test_decontamination(spark):
    rng = random.Random(6)
    items = [words(rng, rng.randrange(12, 60), 900) for _ in range(29)] + [words(rng, 300, 900)] + [words(rng, 20, 900) + "\n" + words(rng, 8, 900), "too short", None]
    bench = spark.createDataFrame([(i, t, "x") for i, t in enumerate(items)] + [(0, items[0], "x")], "item_id long, text string, doc_id string")
    clean = [words(rng, 300, 900) for _ in range(20)]
    dirty = [f"{words(rng, rng.randrange(0, 90), 900)} {items[i]} {words(rng, 50, 900)}" for i in range(31)]
    got = decontaminate.contaminated(docs(spark, [*clean, *dirty, None, "", "a"]), bench).collect()
    assert {(r.doc_id, r.item_id) for r in got} == {(20 + i, i) for i in range(31)} and len(got) == 31
    kept = decontaminate.without_contaminated(docs(spark, [*clean, *dirty, None]), bench)
    assert {r.doc_id for r in kept.collect()} == {*range(20), 51}
    assert decontaminate.contaminated(docs(spark, clean), bench.limit(0)).count() == 0
    assert decontaminate.contaminated(docs(spark, clean).limit(0), bench).count() == 0


def test_short_items_are_found_whole():
    index = decontaminate.Index([(1, "Which word is it, then?"), (2, "Name the river"), (3, ""), (4, None)])
    found = lambda t: [(n, i) for n, i, *_ in decontaminate.search(index, t)]
    assert found(["so: which word is it then, they asked", "which word is it now", "text\nName the river.\nmore", "name the river again", ""]) == [(2, 2), (0, 1)]


@pytest.mark.parametrize("cells", [1, 300, 1 << 20])
def test_bulk_bound_finds_every_window_over_the_threshold(cells, monkeypatch):
    monkeypatch.setattr(decontaminate, "CELLS", cells)
    rng = random.Random(21)
    items = [(i, words(rng, rng.randrange(5, 70), 60)) for i in range(30)]
    index = decontaminate.Index(items)
    texts = [words(rng, rng.choice([0, 1, 31, 32, 33, 64, 65, 200]), 90) for _ in range(40)]
    want = set()
    for number, text in enumerate(texts):
        w = decontaminate.terms_of(text)
        for a in range(0, max(1, len(w) - 32), 32):
            terms = {index.term[x] for x in w[a : a + 64] if x in index.term}
            score = np.zeros(index.n)
            for t in terms:
                score[index.items[t]] += index.impacts[t]
            if score.max() >= 0.3:
                want.add((number, a // 32))
    lengths = np.array([len(decontaminate.terms_of(t)) for t in texts])
    counts = np.where(lengths > 0, np.maximum(1, -(-(lengths - 32) // 32)), 0)
    flat = [(index.term.get(x, -1), n, k) for n, t in enumerate(texts) for k, x in enumerate(decontaminate.terms_of(t))]
    ids, doc, at = (np.array(x) for x in zip(*[x for x in flat if x[0] >= 0], strict=True))
    got = decontaminate.promising(index, ids, doc, at, counts, 64, 0.3, np.zeros(len(index.term), bool)).tolist()
    number = np.repeat(np.arange(len(texts)), counts)
    first = np.cumsum(counts) - counts
    got = {(int(number[w]), int(w - first[number[w]])) for w in got}
    assert want <= got and len(want) > 20


def test_retrieval_finds_what_the_overlap_accepts():
    rng = random.Random(16)
    common = [f"c{i}" for i in range(6)]
    items = [" ".join(rng.choice(common) if rng.random() < 0.3 else f"r{rng.randrange(2000)}" for _ in range(rng.randrange(16, 90))) for _ in range(40)]
    index = decontaminate.Index(list(enumerate(items)))
    texts, want = [], set()
    for i, item in enumerate(items):
        for share in (0.5, 0.55, 0.6, 0.7):
            w = item.split()
            n = math.ceil(len(w) * share)
            a = rng.randrange(len(w) - n + 1)
            texts.append(" ".join([*(f"f{rng.randrange(10**6)}" for _ in range(rng.randrange(200))), *w[a : a + n], *(f"f{rng.randrange(10**6)}" for _ in range(100))]))
            want.add((len(texts) - 1, i))
            assert min(index.overlap(i, texts[-1].encode().split())) >= decontaminate.OVERLAP
    assert {(number, item) for number, item, *_ in decontaminate.search(index, texts)} >= want


@pytest.mark.parametrize("block", [1, 3, 64])
def test_wand_finds_all_over_the_threshold(block):
    rng = random.Random(7)
    index = decontaminate.Index([(i, words(rng, 20, 50)) for i in range(60)], block)
    for threshold in (0.2, 0.5, 0.9):
        for _ in range(40):
            terms = rng.sample(range(len(index.term)), rng.randrange(1, 30))
            score = Counter()
            for t in terms:
                for i, x in zip(index.items[t], index.impacts[t], strict=True):
                    score[i] += x
            want = {i: s for i, s in score.items() if s >= threshold - 1e-9}
            assert dict(index.retrieve(terms, threshold)) == pytest.approx(want)


# 7


def test_words_pack_and_unpack():
    rng = np.random.default_rng(8)
    cases = [np.zeros(500), np.ones(121), np.arange(1000), np.array([2**64 - 1, 0, 2**60, 2**60 - 1] * 50, dtype=np.uint64), np.zeros(0)]
    cases += [rng.integers(0, 2 ** rng.integers(1, 63, 700, dtype=np.uint64), dtype=np.uint64) for _ in range(20)]
    for ids in cases:
        ids = ids.astype(np.uint64)
        packed, offsets = token_ids.pack(ids)
        assert len(offsets) == -(-len(ids) // token_ids.BLOCK)
        assert (token_ids.unpack(packed, offsets, len(ids)) == ids).all()
    assert len(token_ids.pack(np.zeros(128, np.uint64))[0]) == 3


def test_encoder_with_a_small_memory():
    import pyarrow as pa
    from tokenizers import Tokenizer

    t, rng = Tokenizer.from_file(tokenizer_path()), random.Random(13)
    small = token_ids.WordEncoder(tokenizer_path(), remember=20, together=3)
    for _ in range(5):
        texts = [words(rng, 40, 90) + ". Word, WORD; it's" for _ in range(4)]
        ids, lens = small(pa.array(texts), 2)
        assert ids.tolist() == [x for text in texts for x in [*t.encode(text, add_special_tokens=False).ids, 2]]


def test_token_files(spark):
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(tokenizer_path())
    rng = random.Random(9)
    texts = ["It's He'S, İstanbul. <|endoftext|>. a<|endoftext|>b \x01 x\x01y \x1c q　全角 ΑΣ;x 'Sx. ...!? .a a.́", "", None, "Don't stop. don't STOP, a\nb\tc\r\nd", words(rng, 70_000), "x", "x"]
    ids = [30, 4, 11, -5, 7, 8, 8]
    got = {}
    for r in token_ids.tokenize_to_digests(token_ids.in_id_order(docs(spark, texts, ids)), tokenizer_path()).collect():
        got.setdefault(r.doc_id, []).append((r.start, r.n_tokens, r.ids_crc32))
    start = 0
    for i in sorted(set(ids)):
        for _, text in sorted(x for x in zip(ids, texts, strict=True) if x[0] == i):
            want = [*t.encode(text or "", add_special_tokens=False).ids, 2]
            assert (start, len(want), zlib.crc32(np.array(want, "<u4").tobytes())) in got[i]
            start += len(want)
    assert token_ids.tokenize_to_digests(token_ids.in_id_order(docs(spark, texts, ids).limit(0)), tokenizer_path()).count() == 0


# 8


@pytest.mark.parametrize("seed", range(20))
def test_every_source_stays_within_a_block_of_its_share(seed):
    rng = random.Random(seed)
    shares = mixing.whole_shares([rng.random() + 0.01 for _ in range(rng.randrange(1, 20))], 256)
    assert sum(shares) == 256
    slots = mixing.period_slots(shares)
    owner = {t: s for s, ts in enumerate(slots) for t in ts}
    assert sorted(owner) == list(range(256))
    done = [0] * len(shares)
    for t in range(256):
        done[owner[t]] += 1
        assert all(abs(done[s] - shares[s] * (t + 1) / 256) < 1 for s in range(len(shares)))


def test_exact_weights_hold_over_many_periods():
    sizes = [5_000_000 / 16] + [500_000 / 16 * (0.5 + k / 19) for k in range(18)] + [1.0]
    weights = [n**0.5 for n in sizes]
    weights[-1] = sum(weights) / 5000
    done, total = [0] * len(weights), sum(weights)
    for t, s in zip(range(30_000), mixing.exact_slots([10**6] * len(weights), weights), strict=False):
        done[s] += 1
        assert abs(done[s] - weights[s] / total * (t + 1)) < 1
        if t % 97 == 0:
            assert all(abs(n - w / total * (t + 1)) < 1 for n, w in zip(done, weights, strict=True))
    order = list(mixing.exact_slots([3, 0, 40], [0.5, 0.2, 0.25]))
    assert Counter(order) == {0: 3, 2: 40}


def test_mixing_keeps_all_rows(spark):
    rng = random.Random(10)
    n = 400
    sources = {i: rng.choice(["a", "a", "a", "b", None]) for i in range(n)}
    d = docs(spark, [f"text {i % 300}" for i in range(n)] + ["r", "r", None], [*range(n), n, n, None], sources=sources)
    rows = mixing.schedule(d, {"a": 0.5, "b": 0.25, None: 0.25}, block_rows=4, period=64).collect()
    assert Counter((r.doc_id, r.text) for r in rows) == Counter((r.doc_id, r.text) for r in d.collect())
    blocks = Counter((r.source, r.mix_block) for r in rows)
    assert max(blocks.values()) == 4 and len({r.mix_slot for r in rows}) == len(blocks)
    order = [s for _, s in sorted({(r.mix_slot, r.source) for r in rows}, key=lambda x: x[0])]
    share = {"a": 0.5, "b": 0.25, None: 0.25}
    upto = min(-(-sum(1 for r in rows if r.source == s) // 4) / w for s, w in share.items() if any(r.source == s for r in rows))
    known = [s for s in order if s in share]
    for t in range(1, int(upto * 0.8)):
        assert all(abs(known[:t].count(s) - w * t) < 1.5 for s, w in share.items())
    assert mixing.mixed(d).columns == d.columns
    assert mixing.schedule(d.limit(0)).count() == 0


def test_document_groups_come_from_the_fingerprint_index_first(spark, monkeypatch):
    """Long near copies are linked by SimHash; a similarity of 0.8 that its bits miss is still found by the sets."""
    rng = random.Random(5)
    long, mid = words(rng, 3000, 5000).split(), words(rng, 200, 5000).split()
    texts = [" ".join(long), " ".join([*long, "tail"]), " ".join(mid), " ".join(mid[:182] + words(rng, 18, 5000).split()), words(rng, 300, 5000)]
    asked = []

    def by_index(entries, *how, made=simhash.fingerprint_links):
        out = made(entries, *how).localCheckpoint()
        ids = {r.e: r.doc_id for r in entries.collect()}
        asked.extend({ids[r.a], ids[r.b]} for r in out.collect())
        return out

    monkeypatch.setattr(simhash, "fingerprint_links", by_index)
    got = {r.doc_id: r.component_id for r in simhash.near_documents(docs(spark, texts)).collect()}
    assert {0, 1} in asked
    assert got == {0: 0, 1: 0, 2: 2, 3: 2, 4: 4}


# 9

RULES = [urls.rule(*r) for r in (("block", "com/en/"), ("allow", "example.com/en/7"), ("block", "bad.org/"))]


def test_rules(spark):
    cases = {
        "http://A.Example.COM/en/71?x": ("a.example.com", "/en/71", "example.com/en/7", "allow"),
        "https://x.com/en/7": ("x.com", "/en/7", "com/en/", "block"),
        "https://xcom/en/7": ("xcom", "/en/7", None, "allow"),
        "http://bad.org?q=http://x/y": ("bad.org", "", None, "allow"),
        "http://bad.org/#f": ("bad.org", "/", "bad.org/", "block"),
        "nothing": ("", "", None, "allow"),
        None: ("", "", None, "allow"),
    }
    pages = spark.createDataFrame([(i, u, None, "h") for i, u in enumerate(cases)], "page_id long, url string, html string, host string")
    got = {r.page_id: (r.host, r.path, r.rule, r.verdict) for r in urls.judge(pages, RULES).collect()}
    assert got == dict(enumerate(cases.values()))
    assert urls.judge(pages.limit(0), RULES).count() == 0


def test_rules_of_the_query_are_those_of_the_contract(spark, tmp_path):
    import duckdb

    cases = {
        "http://a.com/en/1": ("com/en/", "block"),
        "http://example.com/en/70": ("example.com/en/7", "allow"),
        "http://a.net/de/8": ("net/de/", "allow"),
        "http://example.net/de/7": ("net/de/", "allow"),
        "http://w.example.net/de/81": ("example.net/de/8", "block"),
        "http://a.org/es/1": ("org/es/", "block"),
        "http://a.org/en/1": (None, "allow"),
    }
    spark.createDataFrame([(i, u, None) for i, u in enumerate(cases)], "page_id long, url string, html string").write.parquet(str(tmp_path / "pages.parquet"))
    got = queries.op9_url_filter(spark, str(tmp_path)).collect()
    assert {r.page_id: (r.rule, r.verdict) for r in got} == dict(enumerate(cases.values()))
    con = duckdb.connect()
    con.execute(f"CREATE VIEW pages AS SELECT * FROM read_parquet('{tmp_path}/pages.parquet/*.parquet')")
    assert sorted(map(tuple, got)) == sorted(con.execute(queries.oracle_sql()["op9_url_filter"]).fetchall())


def test_trust_and_distrust_spread(spark):
    link = lambda *to: "".join(f'<a HREF="{t}">x</a>' for t in to)
    rows = [
        (1, "http://example.com/en/7", link("http://friend.net/", "//friend.net/b")),
        (2, "http://friend.net/", link("http://pal.net/x")),
        (3, "http://shady.net/", link("http://bad.org/", "http://bad.org/2", "/own")),
        (4, "http://bad.org/", link("http://shady.net/")),
        (5, "http://lone.net/", None),
        (6, "http://pal.net/", link("http://pal.net/own")),
    ]
    got = {r.host: r.verdict for r in urls.judge(spark.createDataFrame(rows, "page_id long, url string, html string"), RULES).collect()}
    assert got == {"example.com": "allow", "friend.net": "allow", "pal.net": "allow", "shady.net": "block", "bad.org": "block", "lone.net": "allow"}


def test_rank_matches_power_iteration(spark):
    rng = np.random.default_rng(11)
    a = (rng.random((7, 7)) < 0.4) * rng.integers(1, 5, (7, 7)) * (1 - np.eye(7))
    edges = spark.createDataFrame([(f"h{i}", f"h{j}", float(a[i, j])) for i in range(7) for j in range(7) if a[i, j]], "src string, dst string, weight double")
    seeds = spark.createDataFrame([("h0", 2.0), ("h3", 1.0)], "host string, weight double")
    got = {r.host: r.score for r in urls.personalised_rank(urls.shares(edges, "src", "dst"), seeds, rounds=10).collect()}
    p = a / np.maximum(a.sum(1, keepdims=True), 1)
    start = np.array([2, 0, 0, 1, 0, 0, 0]) / 3
    x = start.copy()
    for _ in range(10):
        x = 0.15 * start + 0.85 * x @ p
    assert all(got.get(f"h{i}", 0.0) == pytest.approx(x[i]) for i in range(7))


# 10


def test_exact_search(spark):
    rng = np.random.default_rng(12)
    rows = [(int(i), [float(x) for x in rng.normal(size=rng.integers(1, 24))], 0, "q") for i in range(600)]
    rows += [(600, None, 0, "q"), (601, [1.0, None], 0, "q"), (602, [float("nan")], 0, "q"), (603, [float("inf")], 0, "q"), (604, [], 0, "q"), (None, [1.0], 0, "q"), (5, rows[5][1], 0, "q")]
    v = topk.quantised(spark.createDataFrame(rows, "vec_id long, embedding array<float>, label int, q string"))
    got = topk.top_k(v, v.where("vec_id % 100 = 0"), 10, query_rows=2, candidate_rows=50).collect()
    data = [(r.vec_id, r.q) for r in v.collect()]
    for q, x in data:
        if q % 100 == 0:
            want = sorted(((-sum(a * b for a, b in zip(x, y, strict=False)), i) for i, y in data if i != q))[:10]
            assert [(r.vec_id, -r.score) for r in sorted((r for r in got if r.query_id == q), key=lambda r: r["rank"])] == [(i, s) for s, i in want]
    few = v.where("vec_id < 4")
    assert topk.top_k(few, few.where("vec_id = 0")).count() == 3
    assert topk.top_k(v.limit(0), v.limit(0)).count() == 0


# sizes of what is written, sent and compared


def test_packing_takes_no_step_a_word(monkeypatch):
    class Counted(np.ndarray):
        asked = 0

        def __getitem__(self, at):
            Counted.asked += 1
            return np.asarray(super().__getitem__(at))

    monkeypatch.setattr(token_ids, "_BITS", token_ids._BITS.view(Counted))
    ids = np.random.default_rng(3).integers(0, 49_000, 5000).astype(np.uint64)
    words, offsets = token_ids.pack(ids)
    assert (token_ids.unpack(words, offsets, len(ids)) == ids).all() and Counted.asked < 20


def test_scoring_in_rounds_gives_the_same(spark, tmp_path):
    rng = random.Random(8)
    texts = [None, "", *(words(rng, rng.randrange(1, 60), 50) for _ in range(150)), "w1 " * 700]
    docs(spark, texts, langs={k: "de" for k in range(40)}).repartition(3).write.parquet(str(tmp_path / "d"))
    d = spark.read.parquet(str(tmp_path / "d"))
    labels = spark.createDataFrame([(k, k % 3 % 2, 0) for k in range(len(texts))], "doc_id long, quality int, toxic int")
    one, three = ({r.doc_id: r for r in quality_lm.judged(d, labels, shards=7, pairs_from=1, rounds=n).collect()} for n in (1, 3))
    assert len(one) == len(texts) and one.keys() == three.keys()
    for k, r in one.items():
        assert r.n_words == three[k].n_words and r.perplexity == pytest.approx(three[k].perplexity, rel=1e-9) and r.rejected == three[k].rejected
    assert quality_lm.same_again(d) and not quality_lm.same_again(d.repartition(3))


def test_shuffle_files_of_a_step_go_with_it(spark):
    import time

    files = lambda: spark._jvm.org.apache.spark.SparkEnv.get().blockManager().diskBlockManager().getAllFiles().mkString(",").count("shuffle_")
    before = files()
    found = cut(spark.range(1000).repartition(4, "id").groupBy((F.col("id") % 7).alias("k")).count())
    for _ in range(50):
        if files() <= before:
            break
        time.sleep(0.1)
    assert files() <= before and found.count() == 7
    assert found.join(spark.range(7), found["k"] == F.col("id")).count() == 7


def test_near_documents_with_long_texts_of_common_passages(spark):
    rng = random.Random(11)
    passages = [[f"p{k}x{i}" for i in range(30)] for k in range(8)]
    texts = []
    for k in range(14):
        size = (60, 300, 1200, 2500)[k % 4]
        base = [f"t{k}x{rng.randrange(size)}" for _ in range(size)]
        for p in rng.sample(passages, 4):
            at = rng.randrange(size)
            base[at:at] = p
        for share in (0, 0.01, 0.02, 0.03):
            copy = [f"c{rng.random()}" if rng.random() < share else w for w in base]
            texts.append(" ".join(copy[: len(copy) - rng.randrange(1 + len(copy) // 9)]))
    rng.shuffle(texts)
    sets = {}
    for i, t in enumerate(texts):
        w = t.split()
        sets[i] = {tuple(w[k : k + 5]) for k in range(len(w) - 4)}
    near = lambda a, b: 5 * len(a & b) >= 4 * len(a | b)
    got = {r.doc_id: r.component_id for r in simhash.near_documents(docs(spark, texts), chunk=5).collect()}
    assert got == brute_classes(sets, near)


def test_long_sets_that_share_a_key_are_no_candidates():
    rng = np.random.default_rng(4)
    sets = [np.sort(rng.integers(0, 1 << 63, 2000).astype(np.uint64)) for _ in range(12)]
    sets.append(np.sort(np.concatenate([sets[0][:1900], rng.integers(0, 1 << 63, 100).astype(np.uint64)])))
    bits = [np.bincount((x & np.uint64(511)).astype(int), minlength=512) & 1 for x in sets]
    sketches = [np.packbits(b.astype(np.uint8)).view(np.int64).tolist() for b in bits]
    wide = [simhash.wide_sketches(x, np.array([len(x)]))[0] for x in sets]

    def found(at, wide):
        row = {"node": list(range(13)), "sig": [[at, k, len(x), *s] for k, (x, s) in enumerate(zip(sets, sketches, strict=True))], "split": None, "wide": wide}
        schema = pa.schema([("node", pa.list_(pa.int64())), ("sig", pa.list_(pa.list_(pa.int64()))), ("split", pa.int32()), ("wide", pa.list_(pa.binary()))])
        return [(x["a"], x["b"]) for b in simhash._may_be_near([pa.RecordBatch.from_pylist([row], schema=schema)]) for x in b.to_pylist()]

    assert found(0, wide) == [(0, 12)] and (0, 12) in found(0, [None] * 13)
    # the first key that two near sets share stands in the first ninth of sets of one size
    assert found(222, wide) == [(0, 12)] and not found(223, wide)
