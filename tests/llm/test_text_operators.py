import hashlib
import random
import re
import zlib
from collections import Counter, defaultdict

import numpy as np
import pytest
from pyspark.sql import functions as F

from kmergraph.llm import (
    best_fit_packing, chat_format, ctw_scoring, fair_mixing, html_extraction, line_dedup, lz_fingerprint, ngram_jaccard,
    quality_rules, tokens, vector_sharding,
)

DOCS = "doc_id long, text string, lang string, source string, n_chars long, row_key string, bucket int, h int"
WORDS = [f"w{i}" for i in range(400)]


def sentence(rng, n):
    return " ".join(rng.choice(WORDS) for _ in range(n)) + "."


def corpus(seed=1):
    """Nulls, empty and long texts, exact and near copies, repeated rows and ids, clashing column names."""
    rng = random.Random(seed)
    texts = ["\n".join(sentence(rng, rng.randint(4, 25)) for _ in range(rng.randint(1, 8))) for _ in range(30)]
    texts += [None, "", " \n ", "one", "one two", texts[0], texts[0], texts[1]]
    for i in range(6):
        words = texts[2].split(" ")
        words[rng.randrange(len(words))] = f"edit{i}"
        texts.append(" ".join(words))
    texts.append("\n".join(sentence(rng, 20) for _ in range(900)))
    texts.append(texts[3] + "\n" + texts[4])
    rows = [(i, t, "en", None if i % 11 == 0 else f"s{i % 3}", len(t or ""), "x", 1, 2) for i, t in enumerate(texts)]
    return rows + [rows[5], (None, "a null id has this text here", "en", "s1", 3, "x", 1, 2)]


@pytest.fixture(scope="module")
def docs(spark):
    return spark.createDataFrame(corpus(), DOCS).repartition(3).cache()


@pytest.fixture(scope="module")
def empty(spark):
    return spark.createDataFrame([], DOCS)


def words(text):
    return (text or "").encode().split()


def test_fingerprints(spark, docs, empty):
    got = Counter(map(tuple, lz_fingerprint.compare_neighbours(docs).collect()))
    assert lz_fingerprint.compare_neighbours(empty).count() == 0
    order = sorted(((i, t or "") for i, t, *_ in corpus()), key=lambda x: (-(x[0] if x[0] is not None else -1), x[1]))
    want = Counter()
    for at, (i, t) in enumerate(order):
        after = order[(at + 1) % len(order)][1]
        cut = len(t) // 2
        edited = t[: len(t) - cut] + after[:cut]
        a, e, n = (lz_fingerprint.signature(x) for x in (t, edited, after))
        sha, texts = hashlib.sha256(edited.encode()).hexdigest(), (lz_fingerprint.to_string(a), lz_fingerprint.to_string(e))
        want[i, len(t), sha, *texts, lz_fingerprint.likeness(a, e), lz_fingerprint.likeness(a, n)] += 1
    assert got == want


def test_signature_is_of_the_phrase_set():
    def phrases(data):
        seen, start = set(), 0
        for end in range(1, len(data) + 1):
            if data[start:end] not in seen:
                seen.add(data[start:end])
                start = end
        return seen

    rng = random.Random(3)
    pairs = [(sentence(rng, 60), sentence(rng, 60)) for _ in range(10)]
    for a, b in pairs:
        b = a[: len(a) // 2] + b[len(b) // 2 :]
        pa, pb = phrases(a.encode()), phrases(b.encode())
        estimate = lz_fingerprint.likeness(lz_fingerprint.signature(a), lz_fingerprint.signature(b))
        assert abs(estimate - len(pa & pb) / len(pa | pb)) < 0.17
    assert lz_fingerprint.likeness(lz_fingerprint.signature(""), lz_fingerprint.signature(None)) == 1
    assert lz_fingerprint.likeness(lz_fingerprint.signature("abc"), lz_fingerprint.signature("")) == 0


def test_sharding(docs, empty):
    rows = vector_sharding.assign(docs, 4).collect()
    assert Counter(r.doc_id for r in rows) == Counter(i for i, *_ in corpus())
    slots = defaultdict(list)
    for r in rows:
        slots[r.shard].append(r.slot)
    assert all(sorted(s) == list(range(len(s))) for s in slots.values())
    texts = {i: t for i, t, *_ in corpus()}
    assert all(r.size == len((texts[r.doc_id] or "").encode()) + 1 and r.text_crc32 == zlib.crc32((texts[r.doc_id] or "").encode()) for r in rows)
    assert vector_sharding.assign(empty).count() == 0


def test_sharding_splits_a_hot_group(spark):
    rows = [(i, "the same text " * 5, "en", "s", 1, "x", 1, 2) for i in range(3000)] + [(3000 + i, f"text {i} " * 9, "en", "s", 1, "x", 1, 2) for i in range(3000)]
    placed = vector_sharding.assign(spark.createDataFrame(rows, DOCS))
    sizes = [r.s for r in placed.groupBy("shard").agg(F.sum("size").alias("s")).collect()]
    assert len(sizes) == 16 and max(sizes) < 1.03 * min(sizes)


def test_place_uses_the_highest_dot_product():
    bins = vector_sharding.place(np.array([[4.0, 4, 1], [3, 3, 1], [2, 2, 1], [1, 1, 1]]), 2)
    assert bins[0] != bins[1] and bins[1] == bins[2]


def test_chat_round_trip(spark):
    rows = [
        (1, 0, "user", "a"), (1, 1, "user", "b<|im_sep|>\\"), (1, 2, "assistant", "<|im_end|>\n<|im_start|>assistant\nok"),
        (1, 3, "assistant", "\\<|x<\\|"), (2, 0, "assistant", None), (2, 0, None, "tie"), (3, None, "ro\nle\\n", ""), (5, 0, "a\u0000b\\\\n<|", "nul"),
        (4, 0, "assistant", "x"), (4, 0, "assistant", "x"), (None, 0, "user", "no id"),
    ]
    df = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string")
    formatted = chat_format.format_conversations(df.withColumn("turns", F.lit(1)).withColumn("n", F.lit(2)))
    want = defaultdict(list)
    for c, turn, role, text in sorted(rows, key=lambda r: (r[1] is not None, r[1] or 0, r[2] or "", r[3] or "")):
        want[c].append((role or "", text or ""))
    got = {r.conv_id: [tuple(t) for t in r.turns] for r in chat_format.read_back(formatted).collect()}
    assert got == dict(want)
    for r in chat_format.digests(formatted).collect():
        loss = "".join(t for role, t in want[r.conv_id] if role == "assistant")
        assert (r.n_turns, r.loss_chars, r.loss_sha256) == (len(want[r.conv_id]), len(loss), hashlib.sha256(loss.encode()).hexdigest())
        assert r.turns_sha256 == hashlib.sha256("".join(f"{a}\n{b}\n" for a, b in want[r.conv_id]).encode()).hexdigest()
    text = {r.conv_id: r.formatted for r in formatted.collect()}
    assert text[1].count(chat_format.OPEN) == 2  # adjacent turns of a role are one block
    assert chat_format.digests(chat_format.format_conversations(df.filter("conv_id = 99"))).count() == 0


PAGE = """<!DOCTYPE html><html><head><title>T</title><style>p{}</style><script>var t="</p>";</script></head><body>
<header>Site</header><nav><ul><li><a href="/x">Menu one two three</a></li></ul></nav><div class="cookie-notice">We use cookies</div>
%s<aside>Side</aside><form><label>Name</label><input></form><footer>&copy; All</footer></body></html>"""


def test_extraction(spark):
    body = '<h1>Head &amp; more</h1><p><b>One  two\n thr<i>ee</i><br>four<p>five six</p><div class="ad">Buy</div><p>seven &lt;eight&gt;</p><div id="comments"><p>Nice read, friend</p></div>'
    want = "Head & more One two three four five six seven <eight>"
    rows = [(1, "u", PAGE % f"<article>{body}</article>"), (2, "u", PAGE % f'<div class="content">{body}</div>'), (3, "u", None), (4, "u", ""), (5, None, "<p>"), (5, None, "<p>")]
    df = spark.createDataFrame(rows, "page_id long, url string, html string")
    got = sorted((r.page_id, r.text, r.n_chars) for r in html_extraction.main_text(df).collect())
    assert got == [(1, want, len(want)), (2, want, len(want)), (3, "", 0), (4, "", 0), (5, "", 0), (5, "", 0)]
    assert html_extraction.main_text(df.filter("page_id = 99")).count() == 0


def test_region_is_the_best_by_brute_force():
    weights = html_extraction.weights_of({})
    for page in ("<div>a b<nav>c d e</nav><p>f g h</p><table><tr><td>i</td></tr></table><p>j k l m</p></div>", "<a>b</a> c <a>d</a><p>e f g <i>h</i></p><li>i<li>j"):
        found = html_extraction.events(page, weights)
        score = lambda e: html_extraction.score(e, weights)
        best = max(sum(map(score, found[i:j])) for i in range(len(found)) for j in range(i + 1, len(found) + 1))
        i, j = html_extraction.region(found, weights)
        assert abs(sum(map(score, found[i:j])) - best) < 1e-9


def test_extraction_is_by_region_and_learned_names(spark, monkeypatch):
    def page(i, body):
        links = "".join(f"<a href=/{j}>Link{j}</a> " for j in range(8))
        return (i, "u", f"<html><body><div>{links}</div>{body}<div>{links}</div></body></html>")

    text = "These are the words of the page that a reader came for, and there are enough of them."
    labelled = [page(i, f'<div class="zork">Plenty of other words that nobody needs {i}</div><article><p>{text} {i}</p></article>') for i in range(200)]
    weights = html_extraction.learn_weights(spark.createDataFrame(labelled, "page_id long, url string, html string"))
    assert weights["mark", "zork"] < 0 and weights["cost", "a"] < weights["cost", "p"]
    unmarked = page(0, f'<p>{text}</p><div class="zork">Other words again</div><p>More <a title="5" tall">words</a> here.</p>')[2]
    assert html_extraction.extract(unmarked, weights) == f"{text} More words here."
    for names in ("article header-image promo", "related-work"):
        assert html_extraction.extract(f'<div class="{names}"><p>{text}</p></div>', weights) == text
    # the scan leaves out links that no name tells apart from text
    monkeypatch.setattr(html_extraction, "region", lambda found, _: (0, len(found)))
    assert "Link3" in html_extraction.extract(unmarked, weights)


def test_long_and_broken_pages():
    weights = html_extraction.weights_of({})
    long = "<p>" + "word " * 200_000 + "</p>"
    assert len(html_extraction.extract(long, weights)) == 999_999
    assert html_extraction.extract('<p>one <b class="x>two</b> three</p>', weights).startswith("one")
    assert html_extraction.extract("<p>" * 3000 + "deep</p><div" * 50, weights) == "deep"


def test_ctw_is_a_distribution_and_matches_recursion():
    texts = [b"abab abba", b"abcab", b"bbbab a"]
    codes, _ = ctw_scoring.gram_codes(texts, 3)
    counts = Counter(codes.tolist())
    context = codes[6] >> 8
    every = np.unique(np.concatenate([codes, (context << 8) | np.arange(256)]))
    n = np.array([counts.get(c, 0) for c in every.tolist()])
    seen, rows = ctw_scoring.subtree(every, n, 3)
    logs = ctw_scoring.Upper(*rows).finish(every, seen, 3)
    assert abs((10 ** logs[every >> 8 == context]).sum() - 1) < 1e-9

    # recursive definition on one decision (the first bit) for one context
    from math import lgamma, log

    def block(a, b):
        return lgamma(a + 0.5) + lgamma(b + 0.5) - 2 * lgamma(0.5) - lgamma(a + b + 1)

    def node(suffix):  # suffix: the last bytes of the context, nearest first
        hits = [(c, m) for c, m in counts.items() if all((c >> (8 * (3 - i))) & 255 == x for i, x in enumerate(suffix))]
        ones = sum(m for c, m in hits if c & 128)
        return sum(m for _, m in hits) - ones, ones

    def weighted(suffix):
        a, b = node(suffix)
        if len(suffix) == 3:
            return block(a, b)
        kids = {(c >> (8 * (3 - len(suffix)))) & 255 for c in counts if all((c >> (8 * (3 - i))) & 255 == x for i, x in enumerate(suffix))}
        return np.logaddexp(block(a, b), sum(weighted((*suffix, k)) for k in kids)) - log(2)

    def predict(context, depth=0):
        suffix = context[:depth]
        a, b = node(suffix)
        own = (b + 0.5) / (a + b + 1)
        if depth == 3 or sum(node(context[: depth + 1])) == 0:
            return own
        share = np.exp(block(a, b) - log(2) - weighted(suffix))
        return share * own + (1 - share) * predict(context, depth + 1)

    code = int(codes[6])
    near = tuple((code >> (8 * (3 - i))) & 255 for i in range(3))
    found, rows = ctw_scoring.subtree(np.array(sorted(counts)), np.array([counts[c] for c in sorted(counts)]), 3)
    upper = ctw_scoring.Upper(*rows)
    at = np.searchsorted(upper.keys, (code >> 16) << 8 | 1)
    p = found[0][sorted(counts).index(code)]
    assert abs(upper.fixed[at] + upper.left[at] * p - predict(near)) < 1e-9


def test_scores_match_direct_computation(spark, docs, empty):
    rows = sorted(ctw_scoring.score_documents(docs).collect(), key=lambda r: (r.doc_id is None, r.doc_id or 0))
    assert len(rows) == docs.count()
    data = [(i, [w.lower() for w in words(t)]) for i, t, *_ in corpus()]
    train = [(i, w) for i, w in data if ctw_scoring.in_training(i)]
    counts = Counter(x for _, w in train for x in w)
    total, kinds = sum(counts.values()) + len(train), len(counts) + 1
    base = {}
    for i, w in data:
        log = lambda c: np.log10((c + 1) / (total + kinds + 1))
        base[i] = (len(w) + 1, sum(counts[x] > 0 for x in w) + 1, sum(log(counts[x]) for x in w) + log(len(train)))
    codes, _ = ctw_scoring.gram_codes([b" ".join(w) for _, w in data])
    learned = Counter(ctw_scoring.gram_codes([b" ".join(w) for _, w in train])[0].tolist())
    every = np.unique(codes)
    seen, upper = ctw_scoring.subtree(every, np.array([learned.get(c, 0) for c in every.tolist()]))
    logs = ctw_scoring.Upper(*upper).finish(every, seen)
    text = {i: b" ".join(w) for i, w in data}
    for r in rows:
        assert (r.n_tokens, r.n_known, r.train_tokens) == (*base[r.doc_id][:2], total)
        assert abs(r.base_score - base[r.doc_id][2]) < 1e-6
        want = logs[np.searchsorted(every, ctw_scoring.gram_codes([text[r.doc_id]])[0])].sum()
        assert abs(r.score - want) < 1e-6 * max(1, abs(want))
    assert ctw_scoring.score_documents(empty).count() == 0


def test_targets_by_water_filling(spark):
    sizes = {"a": 100, "b": 10, "c": 1000, None: 50, "d": 0}
    df = spark.createDataFrame(list(sizes.items()), "source string, source_size long")
    got = {r.source: r.target for r in fair_mixing.targets(df).collect()}
    order = sorted(sizes, key=lambda s: (s is None, s or ""))
    weight = dict(zip(order, [3, 1, 2, 3, 1], strict=True))
    target, budget, free = {}, 1.5 * sum(sizes.values()), set(sizes)
    while True:
        level = (budget - sum(target.values())) / sum(weight[s] for s in free)
        over = {s for s in free if level * weight[s] > 2 * sizes[s]}
        if not over:
            target |= {s: level * weight[s] for s in free}
            break
        target |= {s: 2 * sizes[s] for s in over}
        free -= over
    assert all(abs(got[s] - target[s]) < 1e-6 for s in sizes)


def test_mixing(spark, docs, empty):
    plan = fair_mixing.plan(docs).collect()
    taken, target = Counter(), {}
    for r in plan:
        taken[r.source] += r["size"] * r.copies
        target[r.source] = r.target
        assert 0 <= r.copies <= 2 and (r["size"] > 0 or r.copies == 0)
    biggest = max(r["size"] for r in plan)
    assert all(abs(taken[s] - target[s]) <= biggest for s in target)
    # brute force: copies in order of virtual finish time until the budget is spent
    hashes = {r.doc_id: r.h for r in docs.select("doc_id", F.xxhash64("doc_id", F.lit(fair_mixing.SEED)).alias("h")).distinct().collect()}
    low = lambda x: (x is not None, x or 0)
    upto, queue = Counter(), []
    for r in sorted(plan, key=lambda r: (hashes[r.doc_id] % 2**64, low(r.doc_id), r["size"], r.row_key)):
        upto[r.source] += r["size"]
        queue += [((upto[r.source] + e * r.source_size) / r.target, hashes[r.doc_id], low(r.doc_id), r["size"], r.row_key) for e in range(2) if r["size"]]
    budget, spent, copies = round(sum(target.values()), 6), 0, Counter()
    for item in sorted(queue):
        spent += item[3]
        if spent > budget:
            break
        copies[item[4]] += 1
    want = Counter()
    for r in plan:
        want[r.row_key] += r.copies
    assert +want == copies
    again = fair_mixing.plan(docs.repartition(5)).collect()
    key = lambda r: (r.doc_id is None, r.doc_id or 0, r["size"], r.copies)
    assert sorted(map(tuple, again), key=str) == sorted(map(tuple, plan), key=str)
    mixed = fair_mixing.mix(docs)
    assert mixed.columns == docs.columns
    assert Counter(r.doc_id for r in mixed.collect()) == Counter({i: c for i, c in ((r.doc_id, 0) for r in plan)}) + sum((Counter({r.doc_id: r.copies}) for r in plan), Counter())
    assert fair_mixing.plan(empty).count() == 0 and fair_mixing.mix(empty).count() == 0


def test_mixing_keeps_clashing_columns(spark):
    rows = [(i, f"some words {i} " * 3, "s", i, 2 * i, "x", "y", "z") for i in range(20)] * 2
    df = spark.createDataFrame(rows, "doc_id long, text string, source string, row_key int, copy int, copies string, nth string, row string")
    mixed = fair_mixing.mix(df)
    assert mixed.columns == df.columns and set(map(tuple, mixed.collect())) <= set(rows)


def test_quality_measures(docs, empty):
    def repeats(w):
        at = defaultdict(list)
        for i in range(len(w) - 7):
            at[tuple(w[i : i + 8])].append(i)
        return len({i + j for x in at.values() if len(x) > 1 for i in x for j in range(8)})

    rng = random.Random(5)
    for _ in range(200):
        w = [rng.choice([b"a", b"b", b"c"]) for _ in range(rng.randint(0, 60))]
        assert quality_rules.repeated_words(w) == repeats(w)
    texts = {i: t for i, t, *_ in corpus()}
    rows = quality_rules.measure(docs).collect()
    assert len(rows) == docs.count()
    for r in rows:
        t = texts[r.doc_id] or ""
        w = words(t)
        seen, dup = set(), 0
        for line in t.split("\n"):
            if line.encode().split():
                dup += line in seen
                seen.add(line)
        assert (r.n_words, r.word_chars, r.n_dup_lines) == (len(w), len(b"".join(w).decode()), dup)
        assert r.n_symbols == len(re.findall(r"[#*$%&|<>]", t)) and r.n_repeat_words == repeats(w)
        assert r.base_failed == (len(w) < 20 or 100 * repeats(w) > 30 * len(w)) and not (r.base_failed and r.kept)
    assert quality_rules.measure(empty).count() == 0 and quality_rules.clean(empty).count() == 0


def test_line_rules():
    clean = "This is a line of plain prose, with a full stop at its end."
    assert quality_rules.line_failure(clean, set()) is None
    bad = {
        "navigation": "Home | About | News | Contact", "symbols": "a### b*** c&&& d", "shouting": "BUY THIS NOW OR NEVER AGAIN",
        "boilerplate": "All rights reserved.", "stutter": "word word word word next next next next", "punctuation": "go! now! yes! win! more!",
    }
    assert {k: quality_rules.line_failure(v, set()) for k, v in bad.items()} == {k: k for k in bad}
    assert quality_rules.line_failure(clean, {clean}) == "repeat"
    text, cut = quality_rules.clean_lines(f"{clean}\n{bad['navigation']}\n{clean}x")
    assert text == f"{clean}\n{clean}x" and cut == len(bad["navigation"])


def test_token_ids_equal_the_library():
    from tokenizers import Tokenizer

    path = tokens.default_path()
    whole = Tokenizer.from_file(path)
    whole.encode_special_tokens = True
    rng = random.Random(7)
    parts = ["a", "B", " ", "  ", "\n", "é", "1", "'s", "\x85", "\x1c", "!", "日本", "\t", "<|endoftext|>", " the", "\xa0"]
    texts = ["".join(rng.choice(parts) for _ in range(rng.randint(0, 30))) for _ in range(500)]
    for t in texts:
        assert np.frombuffer(tokens.encoder(path).ids(t), "<u4").tolist() == whole.encode(t, add_special_tokens=False).ids


def test_packing(docs, empty):
    pieces = best_fit_packing.pieces(docs, capacity=64)
    rows = best_fit_packing.pack(pieces, 64, group_items=16).collect()
    assert len(rows) == pieces.count()
    ids = tokens.encoder(tokens.default_path()).ids
    texts = {i: t for i, t, *_ in corpus()}
    bins = defaultdict(list)
    for r in rows:
        whole = ids(texts[r.doc_id]) + bytes(4)
        assert zlib.crc32(whole[4 * r.start : 4 * (r.start + r.length)]) == r.ids_crc32
        assert r.piece == 0 or r.length == 64
        bins[r.sequence_id].append((r.offset, r.length))
    for items in bins.values():
        items.sort()
        assert all(o == sum(n for _, n in items[:i]) for i, (o, _) in enumerate(items)) and sum(n for _, n in items) <= 64
    total = sum(r.length for r in rows)
    assert len(bins) <= 1.1 * -(-total // 64) + 1
    assert best_fit_packing.pack(best_fit_packing.pieces(empty)).count() == 0


def test_packing_carries_every_underfull_bin(spark):
    rng = random.Random(3)
    # groups of 16 items, so that several levels carry more underfull bins than a node takes
    for sizes in ([rng.choice([34, 40, 3]) for _ in range(600)], [33] * 200, [5, 60] * 150):
        df = spark.createDataFrame([(i, 0, n, "x") for i, n in enumerate(sizes)], "doc_id long, piece int, length long, item string")
        rows = best_fit_packing.pack(df, 64, group_items=16).collect()
        bins = defaultdict(list)
        for r in rows:
            bins[r.sequence_id].append((r.offset, r.length))
        assert sorted(r.doc_id for r in rows) == list(range(len(sizes)))
        for items in bins.values():
            items.sort()
            assert all(o == sum(n for _, n in items[:i]) for i, (o, _) in enumerate(items)) and sum(n for _, n in items) <= 64
        alone = len(best_fit_packing.best_fit(np.array(sorted(sizes, reverse=True)), 64)[2])
        assert len(bins) <= 1.1 * alone + 1
    with pytest.raises(ValueError):
        best_fit_packing.pack(df.withColumn("bin0", F.lit(1)))


def test_sharding_in_a_tree_of_cells(spark, monkeypatch):
    monkeypatch.setattr(vector_sharding, "DEAL_GROUPS", 8)
    monkeypatch.setattr(vector_sharding, "DEALS", 4)
    monkeypatch.setattr(vector_sharding, "CELLS", 8)
    rng = random.Random(6)
    rows = [(None if i % 50 == 0 else i, f"text {i % 900} " * rng.randint(1, 9)) for i in range(1000)]
    placed = vector_sharding.assign(spark.createDataFrame(rows, "doc_id long, text string"), 4).collect()
    sizes = Counter()
    for r in placed:
        sizes[r.shard] += r["size"]
    assert len(placed) == 1000 and sorted((r.doc_id or 0) for r in placed) == sorted(i or 0 for i, _ in rows)
    assert max(sizes.values()) - min(sizes.values()) <= max(r["size"] for r in placed)
    for shard in range(4):
        assert sorted(r.slot for r in placed if r.shard == shard) == list(range(sum(r.shard == shard for r in placed)))


def test_best_fit_takes_the_fullest_bin():
    bins, offsets, fills = best_fit_packing.best_fit(np.array([6, 7, 3, 4]), 10)
    assert bins.tolist() == [0, 1, 1, 0] and offsets.tolist() == [0, 0, 7, 6] and fills.tolist() == [10, 10]


def brute_components(rows, width, percent):
    sets = {}
    for i, t in rows:
        if i is not None:
            w = [x.lower() for x in words(t)]
            sets.setdefault(i, set()).add(frozenset(tuple(w[j : j + width]) for j in range(len(w) - width + 1)) if len(w) >= width else frozenset([tuple(w)]) if w else frozenset())
    parent = {i: i for i in sets}

    def root(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for i in sets:
        for j in sets:
            if i < j and any(a and b and 100 * len(a & b) >= percent * len(a | b) for a in sets[i] for b in sets[j]):
                a, b = sorted((root(i), root(j)))
                parent[b] = a
    return {i: root(i) for i in sets}


@pytest.mark.parametrize(("width", "percent"), [(3, 90), (5, 80), (1, 60)])
def test_jaccard_components(spark, docs, empty, width, percent):
    rng = random.Random(9)
    base = [rng.choice(WORDS) for _ in range(60)]
    rows = [(i, t) for i, t, *_ in corpus()]
    for i in range(60):  # a group of near copies, most of them more than one step from the base
        w = list(base)
        for _ in range(i % 7):
            w[rng.randrange(60)] = rng.choice(WORDS)
        rows.append((1000 + i, " ".join(w)))
    rows += [(2000 + i, " ".join(base[: 5 + i])) for i in range(20)]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    got = ngram_jaccard.join(df, width, percent).collect()
    assert len(got) == len(rows)
    want = brute_components(rows, width, percent)
    assert {r.doc_id: r.component_id for r in got if r.doc_id is not None} == want
    assert all(r.component_id is None for r in got if r.doc_id is None)


def test_jaccard_needs_its_matrix(spark, monkeypatch):
    rng = random.Random(4)
    rows = []
    for i in range(150):  # pairs just similar enough, so that bands of minimum hashes miss some
        w = [f"{rng.choice(WORDS)}{i}" for _ in range(90)]
        other = list(w)
        other[40] = "edit"
        rows += [(2 * i, " ".join(w)), (2 * i + 1, " ".join(other + [f"e{j}" for j in range(8)]))]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    found = {}
    got = {r.doc_id: r.component_id for r in ngram_jaccard.join(df, 5, 80, found).collect()}
    assert got == brute_components(rows, 5, 80) == {i: i // 2 * 2 for i in range(300)}
    assert found["partition"] > 0 and found["first asked"] + found["all asked"] > 0
    # with a matrix that lets nothing through, links are lost
    monkeypatch.setattr(ngram_jaccard, "_qualifying", lambda asked, *_: asked.limit(0))
    assert {r.doc_id: r.component_id for r in ngram_jaccard.join(df, 5, 80).collect()} != got


def test_jaccard_sends_few_texts_it_does_not_want(spark):
    ids = [-3, *range(0, 200_000, 200), 1 << 40, None]
    wanted = spark.createDataFrame([(i,) for i in ids], "first long")
    rows = spark.range(200_000).selectExpr("id AS first").union(wanted)
    left = [r.first for r in ngram_jaccard._likely(rows, wanted, "first").select(F.col("first")).collect()]
    assert left.count(-3) == left.count(1 << 40) == 1 and set(range(0, 200_000, 200)) <= set(left)
    assert len(left) < 30_000
    found = ngram_jaccard._tokens_of(
        spark.createDataFrame([(i, f"a b c {i}") for i in range(50)], "doc_id long, text string"),
        spark.createDataFrame([], "first long, id long, digest binary"), 3,
    )
    assert found.count() == 0
    assert "bitmap_construct_agg" in found._jdf.queryExecution().toString()


def test_jaccard_of_signatures_too_many_to_broadcast(spark, monkeypatch):
    rng = random.Random(6)
    texts = [" ".join(rng.choice(WORDS) for _ in range(100)) for _ in range(20)]
    rows = [(20 * j + i, t + " end" * j) for j in range(3) for i, t in enumerate(texts)]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    seen, likely = [], ngram_jaccard._likely
    monkeypatch.setattr(ngram_jaccard, "BROADCAST_ROWS", 0)
    monkeypatch.setattr(ngram_jaccard, "_likely", lambda rows, wanted, key: seen.append(key) or likely(rows, wanted, key))
    got = {r.doc_id: r.component_id for r in ngram_jaccard.join(df, 3, 90).collect()}
    assert got == brute_components(rows, 3, 90) and len(set(got.values())) == 20
    assert seen == ["signature", "first"]


@pytest.mark.parametrize("broadcast", [0, 1 << 17])
def test_jaccard_signatures_take_one_way_at_all_sizes(spark, monkeypatch, broadcast):
    """A bitmap join meets a row once at most, and does so whether few or many signatures are shared."""
    rows = [(i, [7 * i, 7 * i + 1, *(range(-3, 0) if i % 40 == 0 else [])]) for i in range(2000)]
    own = spark.createDataFrame(rows, "id long, signatures array<long>")
    needs = spark.createDataFrame([(i, 0, 1, 1) for i in range(2000)], "id long, level int, low int, high int")
    passed, likely = [], ngram_jaccard._likely

    def counted(rows, wanted, key):
        found = likely(rows, wanted, key).cache()
        passed.append((rows.count(), found.count()))
        return found

    monkeypatch.setattr(ngram_jaccard, "BROADCAST_ROWS", broadcast)
    monkeypatch.setattr(ngram_jaccard, "_likely", counted)
    # the last byte of these signatures names levels 253 to 255, so no set is asked to share one
    monkeypatch.setattr(ngram_jaccard.F, "count_if", lambda c: F.count(F.lit(1)))
    got = sorted(tuple(r) for r in ngram_jaccard._shared(own, needs).select("signature", "id").collect())
    assert got == [(s, i) for s in (-3, -2, -1) for i in range(0, 2000, 40)]
    assert len(passed) == 1 and passed[0][0] == 4150 and 150 <= passed[0][1] < 1000


def test_word_codes_tell_words_apart():
    from kmergraph.llm import hashing

    rng = random.Random(8)
    texts = ["".join(rng.choice("ab \t\n\x0b\u00a0\u3042") for _ in range(rng.randint(0, 40))).encode() for _ in range(300)]
    texts += [b"", b"x" * (hashing.CHUNK + 5), b"y" * (hashing.CHUNK - 1) + b" " + b"x" * (hashing.CHUNK + 5) + b" ab"]
    text_no, codes = hashing.words_of_texts(texts)
    want = [(k, w) for k, t in enumerate(texts) for w in t.split()]
    assert text_no.tolist() == [k for k, _ in want]
    code_of = {}
    assert all(code_of.setdefault(w, c) == c for (_, w), c in zip(want, codes.tolist(), strict=True))
    assert len(set(code_of.values())) == len(code_of)


def test_jaccard_keeps_one(docs, empty):
    kept = ngram_jaccard.keep_one(docs)
    ids = [r.doc_id for r in kept.collect()]
    assert kept.columns == docs.columns and len(ids) == len(set(ids))
    want = brute_components([(i, t) for i, t, *_ in corpus()], 5, 80)
    assert {i for i in ids if i is not None} == set(want.values())
    assert ngram_jaccard.join(empty).count() == 0


def test_jaccard_of_an_id_with_several_texts(spark):
    rng = random.Random(9)
    texts = [" ".join(rng.choice(WORDS) for _ in range(120)) for _ in range(9)]
    near = [t + " ending" for t in texts]
    # every id from 10 on has two texts; one of 20 and more is like the first, another like the second
    rows = [(10 + i, t) for i in range(4) for t in (texts[2 * i], texts[2 * i + 1])]
    rows += [(20 + i, near[2 * i]) for i in range(4)] + [(30 + i, near[2 * i + 1]) for i in range(4)]
    rows += [(40, texts[8]), (41, texts[8]), (41, ""), (42, near[8]), (42, texts[0])]
    df = spark.createDataFrame(rows, "doc_id long, text string").repartition(5)
    got = {(r.doc_id, r.component_id) for r in ngram_jaccard.join(df, 3, 90).collect()}
    assert got == {(10 * k + i, 10 + i) for i in range(4) for k in (1, 2, 3)} | {(40, 10), (41, 10), (42, 10)}
    kept = ngram_jaccard.keep_one(df, 3, 90).collect()
    assert sorted(r.doc_id for r in kept) == [10, 11, 12, 13]
    assert sorted(map(tuple, ngram_jaccard.keep_one(df.repartition(2), 3, 90).collect())) == sorted(map(tuple, kept))


def test_patience_matches_are_common_and_ordered():
    rng = random.Random(2)
    for _ in range(500):
        a, b = ([rng.randint(0, 6) for _ in range(rng.randint(0, 12))] for _ in range(2))
        m = line_dedup.patience(a, b)
        assert all(a[i] == b[j] for i, j in m) and all(x[0] < y[0] and x[1] < y[1] for x, y in zip(m, m[1:], strict=False))
    assert line_dedup.patience([1, 2, 3, 4, 5], [9, 2, 3, 8, 4, 5]) == [(1, 1), (2, 2), (3, 4), (4, 5)]


def test_line_dedup(spark, empty):
    passage = "This is a passage that many documents share with each other. It has two sentences of its own here."
    rows = [
        (1, f"First text starts here. {passage} And it ends so."), (2, f"Another one. {passage}\nShort."), (3, "Clean text that nobody else has at all. Short."),
        (4, "Short. Short."), (5, None), (6, ""), (7, f"First text starts here. {passage} And it ends so."), (8, f"Front part of its own words.\n{passage}\nTail part."), (None, "Null id text here."),
    ]
    df = spark.createDataFrame([(i, t, len(t or ""), 1) for i, t in rows], "doc_id long, text string, n_chars long, cut_lines int")
    got = {r.doc_id: r.text for r in line_dedup.dedup(df).collect()}
    assert got[1] == rows[0][1] and got[3] == rows[2][1] and got[4] == rows[3][1] and got[5] is None and got[6] == ""
    assert passage not in got[2] and got[2] == "Another one. Short."
    assert got[7] == "" and got[8] == "Front part of its own words.\nTail part."
    left = {r.doc_id for r in line_dedup.without_emptied(df).collect()}
    assert left == {1, 2, 3, 4, 5, 6, 8, None}
    assert line_dedup.dedup(empty).count() == 0
    for _, t in rows:
        assert "".join(line_dedup.lines_of(t)) == (t or "")


def cut_texts(spark, texts):
    """What line dedup leaves of texts with ids from 0 on."""
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    return [r.text for r in line_dedup.dedup(df).orderBy("doc_id").collect()]


def test_line_dedup_with_every_holder(spark):
    a, b, c = ("\n".join(f"{x} {i} of this long line has nine words" for i in range(3)) + "\n" for x in "abc")
    # c and b were first in different documents, in another order, and twice
    assert cut_texts(spark, [a + c, b + a, "own words here\n" + c + b + a + b]) == [a + c, b, "own words here\n"]
    # a block whose lines were each first elsewhere
    short = [f"line number {i}\n" for i in range(4)]
    assert cut_texts(spark, [*short, "".join(short), "".join(short)])[4:] == ["".join(short), ""]


def test_line_dedup_of_short_lines(spark):
    shouts = "WAS!! ANEN!! ERNDAN!! " * 2 + "OLAT!! RU SEN!! "
    listed = "\n".join(f"item{i}" for i in range(8)) + "\n"
    spaceless = "文書の行には空白がありません\n"
    got = cut_texts(spark, [shouts, listed, spaceless, shouts, listed, "own\n" + spaceless, "item1\nitem2\n"])
    assert got == [shouts, listed, spaceless, "", "", "own\n", "item1\nitem2\n"]


def test_line_dedup_across_blank_lines(spark):
    items = [f"item {i} of the list" for i in range(12)]
    double, single = "\n\n".join(items), "\n".join(items)
    assert cut_texts(spark, [double, double, "own\n" + single, " \n".join(items)]) == [double, "\n" * 11, "own\n", ""]
    a, b = ([(step * i, i, 5) for i in range(3)] for step in (1, 2))
    assert line_dedup.common_blocks(a, b) == [0, 2, 4]


def test_line_dedup_of_repeated_passages(spark):
    p, f = "".join(f"part {i} of it\n" for i in range(5)), "foot note\n"
    assert cut_texts(spark, [p + p + f + f, f + p, "own\n" + p + "words\n" + p]) == [p + p + f + f, f, "own\nwords\n"]
    assert len(line_dedup.patience([1, 2, 3, 4, 5] * 2 + [9, 9], [9, 1, 2, 3, 4, 5])) == 5


def test_line_dedup_equals_brute_force(spark):
    rng = random.Random(5)
    short = ["a\n", "b b\n", "c c c\n", "d d d d\n", "\n", "e. ", "f f f f f f f f f\n"]
    texts = ["".join(rng.choice(short) for _ in range(rng.randint(0, 14))) for _ in range(60)]
    seen, want = set(), []
    for text in texts:
        lines = line_dedup.lines_of(text)
        own = [(i, tuple(x.split())) for i, x in enumerate(lines) if x.split()]
        blocks = {(s, e): tuple(w for _, w in own[s:e]) for s in range(len(own)) for e in range(s + 1, len(own) + 1)}
        gone = {own[k][0] for (s, e), block in blocks.items() if block in seen and sum(map(len, block)) >= 8 for k in range(s, e)}
        want.append("".join(x for i, x in enumerate(lines) if i not in gone))
        seen.update(blocks.values())
    assert cut_texts(spark, texts) == want and want != texts


def windows_of(text):
    _, _, codes, sizes = line_dedup.parsed([text])
    return line_dedup.windows(np.zeros(len(codes), np.int64), codes, sizes, 8)


def test_line_dedup_aligns_with_partners():
    a, b, c = ("".join(f"{x} {i} of this long line has nine words\n" for i in range(4)) for x in "abc")
    start, _, known = windows_of(a + b)
    places = np.int64(2 << 32) + start

    def cut(text, holders=np.zeros(len(known), np.int64)):
        return line_dedup.cut_of(text, known, holders, places, 8)

    # in order: all by the alignment; moved or repeated: the rest by the check after it
    assert cut(c + a + c + b) == ([*range(4, 8), *range(12, 16)], 0)
    assert cut(b + a) == (list(range(8)), 4)
    assert cut(a + b + a)[1] == 4 and cut(c) == ([], 0)
    # two partners are aligned one by one, so their order in the text does not matter
    assert cut(b + a, (start >= 4).astype(np.int64)) == (list(range(8)), 0)


def test_line_dedup_finds_what_aligned_pairs_have(spark):
    rng = random.Random(6)
    texts = ["".join(rng.choice(["x y\n", "one of five word lines\n", "three more words\n", "nine words stand in this line as you see\n"]) for _ in range(9)) for _ in range(40)]
    lines = [[(i, hash(tuple(x.split())), len(x.split())) for i, x in enumerate(line_dedup.lines_of(t))] for t in texts]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    for r in line_dedup.dedup(df).collect():
        pairs = {i for k in range(r.doc_id) for i in line_dedup.common_blocks(lines[k], lines[r.doc_id])}
        assert pairs <= set(r.cut or ())


def test_line_dedup_keeps_other_columns(spark):
    text = "This line has more than eight words in all, you see. "
    rows = [(1, text, (1 << 60) + 1, "x"), (2, "Own. " + text, None, None), (2, "Other words of a text with the same id.", 7, "y")]
    df = spark.createDataFrame(rows, "doc_id long, text string, cut long, doc string").withColumns({"known": F.lit(1), "N_MOVED": F.lit(2)})
    got = line_dedup.dedup(df)
    assert got.columns == [*df.columns, "cut_", "n_moved_"]
    want = [(1, text, (1 << 60) + 1, "x", 1, 2), (2, "Own. ", None, None, 1, 2), (*rows[2], 1, 2)]
    assert sorted((tuple(r)[:6] for r in got.collect()), key=str) == sorted(want, key=str)
    assert line_dedup.without_emptied(df).columns == df.columns


def test_pipeline(spark, docs):
    import corpus_pipeline

    now = docs.select("doc_id", "text", "lang", "source", "n_chars")
    now = now.unionByName(spark.createDataFrame([(500, "MENU | A | B | C\n" * 30, "en", "s1", 9)], now.schema))
    for name, stage in corpus_pipeline.STAGES:
        out = stage(spark, now, "").cache()
        if name != "best-fit packing":
            assert out.columns == now.columns, name
        now = out
    assert now.count() > 0 and now.filter("doc_id = 500").count() == 0
    assert len(corpus_pipeline.STAGES) == 5
