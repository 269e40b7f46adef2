"""Corpus operators against brute force on small tables with nulls, ties, repeats, long and empty texts, and extra columns."""

import hashlib
import math
import random
import re

import numpy as np
import pytest
import xxhash
from pyspark.sql import functions as F

from basketlab.llm import backoff_lm, bpe, chat, decontamination, exchange, jaccard_join, line_templates, quality, seed_extend, suffix_dedup, textkit, warc

R = random.Random(3)
VOCAB = ["alpha", "beta", "gamma", "delta", "Épsilon", "zeta", "eta", "x1"]


def prose(n, seed):
    r = random.Random(seed)
    return " ".join(r.choice(VOCAB) + str(r.randrange(40)) for _ in range(n))


BASE = prose(120, 1)
TEXTS = [None, "", "   \n\t", "one two", "ONE two", BASE, BASE, BASE.replace("alpha", "other", 1), BASE[:400] + " tail " + prose(30, 2), prose(60, 5) + "\n" + BASE[100:500], "ab" * 400, prose(3000, 9), "line A 17\nline A 18\nshared boilerplate line here 5", "x\nshared boilerplate line here 6", "shared boilerplate line here 7\ny"]
IDS = [*range(len(TEXTS) - 1), 5]


@pytest.fixture(scope="module")
def docs(spark):
    rows = [(i, t, "x", "y") for i, t in zip(IDS, TEXTS, strict=True)] + [(None, BASE, "x", "y")]
    return spark.createDataFrame(rows, "doc_id long, text string, id string, block string")


def rows_of(df):
    return sorted((tuple(r) for r in df.collect()), key=str)


def words(t):
    return re.findall(r"[^\x20\x09-\x0D]+", t or "")


def pairs(with_null=True):
    return [*zip(IDS, TEXTS, strict=True)] + ([(None, BASE)] if with_null else [])


def test_jaccard_classes(spark, docs):
    def shingles(t):
        w = words(re.sub("[A-Z]", lambda m: m[0].lower(), t or ""))
        return {tuple(w[i : i + 5]) for i in range(len(w) - 4)} if len(w) >= 5 else ({tuple(w)} if w else set())

    ps = pairs(False)
    comp = {i: i for i, _ in ps}

    def root(i):
        while comp[i] != i:
            i = comp[i]
        return i

    for i, a in ps:
        for j, b in ps:
            x, y = shingles(a), shingles(b)
            if x and y and 100 * len(x & y) >= 80 * len(x | y):
                comp[max(root(i), root(j))] = min(root(i), root(j))
    want = sorted([(i, len(shingles(t)), root(i)) for i, t in ps] + [(None, len(shingles(BASE)), None)], key=str)
    assert rows_of(jaccard_join.jaccard_classes(spark, docs)) == want


def test_jaccard_shards(spark, monkeypatch):
    monkeypatch.setattr(jaccard_join, "SHARD_TOKENS", 300)
    r = random.Random(8)
    texts = []
    for g in range(3):
        base = prose(100, 50 + g).split()
        for _ in range(8):
            w = list(base)
            for _ in range(r.randrange(4)):
                w[r.randrange(100)] = "q" + str(r.randrange(10**6))
            texts.append(" ".join(w))
    d = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    sharded = rows_of(jaccard_join.jaccard_classes(spark, d))
    monkeypatch.setattr(jaccard_join, "SHARD_TOKENS", 16_000)
    assert sharded == rows_of(jaccard_join.jaccard_classes(spark, d))


def test_seed_and_extend(spark, docs):
    want = []
    for i, t in pairs():
        w = words(t)
        gone = set()
        for p in range(len(w) - 12):
            win = w[p : p + 13]
            if i is not None and any(j is not None and j < i and any(words(u)[q : q + 13] == win for q in range(len(words(u)) - 12)) for j, u in pairs(False) if u in (BASE, *TEXTS[7:10])):
                gone |= set(range(p, p + 13))
        want.append((i, len(w), len(gone), hashlib.sha256(" ".join(x for k, x in enumerate(w) if k not in gone).encode()).hexdigest()))
    got = seed_extend.dedup_spans(spark, docs)
    assert rows_of(got.drop("repeats")) == sorted(want, key=str)
    for r in got.collect():
        spans = [tuple(map(int, s.split(":"))) for s in r.repeats.split(",") if s]
        assert sum(b - a for a, b in spans) == r.n_removed and all(b - a >= 13 for a, b in spans)
        assert all(x[1] < y[0] for x, y in zip(spans, spans[1:], strict=False))


def test_seeds_extend_to_what_an_earlier_document_has(spark):
    # one hot passage, cut at other places in each document, over words that repeat: many occurrences of one anchor with other surroundings
    r = random.Random(21)
    passage = [f"p{k}" for k in range(60)]
    texts = []
    for i in range(40):
        a, b = sorted((r.randrange(60), r.randrange(60)))
        texts.append(" ".join([f"u{i}x{k}" for k in range(5)] + passage[a:b] + ["z"] * r.randrange(40) + passage[b : b + 30]))
    rows = [(i // 2 if i % 5 == 0 else i, t) for i, t in enumerate(texts)]
    want = []
    for i, t in rows:
        w, gone = t.split(), set()
        earlier = {tuple(v[q : q + 13]) for j, u in rows if j < i for v in [u.split()] for q in range(len(v) - 12)}
        for p in range(len(w) - 12):
            if tuple(w[p : p + 13]) in earlier:
                gone |= set(range(p, p + 13))
        want.append((i, len(w), len(gone), hashlib.sha256(" ".join(x for k, x in enumerate(w) if k not in gone).encode()).hexdigest()))
    d = spark.createDataFrame(rows, "doc_id long, text string").repartition(3)
    assert rows_of(seed_extend.dedup_spans(spark, d).drop("repeats")) == sorted(want, key=str)


def test_equal_runs_are_compared_not_only_hashed(monkeypatch):
    monkeypatch.setattr(seed_extend, "mix", lambda x: x & np.uint64(1))  # nearly every two runs share a hash
    r = np.random.default_rng(2)
    length = r.integers(1, 4, 200)
    anchor = r.integers(0, 3, 200).astype(np.uint64)
    runs = seed_extend.Runs(anchor, length, r.integers(0, 50, 200), r.integers(0, 3, int(length.sum())).astype(np.uint64))
    pick, which, low = seed_extend.distinct_runs(runs)
    ends = np.cumsum(length)
    content = [(int(anchor[k]), *runs.names[e - n : e].tolist()) for k, (e, n) in enumerate(zip(ends, length, strict=True))]
    assert all(content[pick[w]] == c for w, c in zip(which, content, strict=True))
    assert all(low[w] <= i for w, i in zip(which, runs.ids, strict=True))
    back = seed_extend.Runs.load(exchange.pack40(anchor), runs.dump())
    assert (back.ids == runs.ids).all() and (back.length == length).all() and (back.names == runs.names).all()


def test_windows_that_share_a_name_need_the_same_anchor():
    a = seed_extend.Runs(np.array([1, 2], np.uint64), np.array([1, 1]), np.array([5, 5]), np.array([9, 9], np.uint64))
    b = seed_extend.Runs(np.array([2], np.uint64), np.array([2]), np.array([3]), np.array([9, 8], np.uint64))
    assert [x.tolist() for x in seed_extend.earlier_windows([a, b])] == [[False, True], [False, False]]


@pytest.mark.parametrize("hot", [2, 64])
def test_suffix_removal(spark, docs, hot, monkeypatch):
    monkeypatch.setattr(suffix_dedup, "HOT", hot)
    from collections import Counter

    raw = [(i, (t or "").encode()) for i, t in pairs()]
    count = Counter(b[p : p + 200] for _, b in raw for p in range(len(b) - 199))
    want = []
    for i, b in raw:
        gone = np.zeros(len(b), bool)
        for p in range(len(b) - 199):
            if count[b[p : p + 200]] > 1:
                gone[p : p + 200] = True
        spans = int(np.count_nonzero(np.diff(np.concatenate(([0], gone.astype(int)))) == 1))
        want.append((i, len(b), int(gone.sum()), spans, hashlib.sha256(bytes(x for x, g in zip(b, gone, strict=True) if not g)).hexdigest()))
    assert rows_of(suffix_dedup.remove_repeats(spark, docs)) == sorted(want, key=str)


def test_suffix_ranks_brute_force():
    r = random.Random(1)
    for _ in range(150):
        n, top = r.randrange(2, 90), r.choice([1, 2, 4])
        t = np.array([97 + r.randrange(top) for _ in range(n)], np.uint8)
        size = r.randrange(2, min(n, 12) + 1)
        b = t.tobytes()
        cut = [b[i : i + size] for i in range(n - size + 1)]
        assert suffix_dedup.repeated_starts(t, np.arange(len(cut)), size).tolist() == [cut.count(c) > 1 for c in cut]


def contaminated_rule(bench, text, size=13):
    """(n_words, n_hit, item ids, contaminated) of a text."""
    def norm(t):
        return re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", re.sub("[A-Z]", lambda m: m[0].lower(), t or ""))

    w, hit, items = norm(text), set(), set()
    for item, t in bench:
        p = norm(t)
        k = min(size, len(p))
        wins = {tuple(p[i : i + k]) for i in range(len(p) - k + 1)} if k else set()
        for i in range(len(w) - k + 1 if k else 0):
            if tuple(w[i : i + k]) in wins:
                hit |= set(range(i, i + k))
                items.add("null" if item is None else str(item))
    return len(w), len(hit), sorted(items), bool(hit) and 20 * len(hit) >= len(w)


def test_decontamination(spark, docs, monkeypatch):
    rows = [(1, " ".join(BASE.split()[10:40])), (2, "ONE, two"), (3, None), (4, "..."), (2, "ONE, two"), (None, "Épsilon9 x1"), (10, prose(3000, 9)[200:9000]), (11, "x")]
    bench = spark.createDataFrame(rows, "item_id long, text string")
    want = []
    for i, t in pairs():
        n, k, items, bad = contaminated_rule(rows, t)
        want.append((i, n, k, len(items), hashlib.sha256(",".join(items).encode()).hexdigest(), bad))
    monkeypatch.setattr(decontamination, "PIECE_WORDS", 50)
    one = decontamination.contamination(spark, docs, bench)
    assert rows_of(one.drop("spans")) == sorted(want, key=str)
    assert one.where("doc_id = 3").first().spans == "0:7"
    # the same from several shards, and both ways of keeping rows
    assert rows_of(decontamination.contamination(spark, docs, bench, shard_bytes=900)) == rows_of(one)
    for size in (1 << 20, 900):
        kept = decontamination.keep_clean(spark, docs, bench, shard_bytes=size)
        assert kept.columns == docs.columns
        assert sorted(((r.doc_id, r.text) for r in kept.collect()), key=str) == sorted(((i, t) for i, t in pairs() if not contaminated_rule(rows, t)[3]), key=str)


def test_bpe_equals_library(spark, docs):
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(bpe.default_vocabulary())
    extra = spark.createDataFrame([(50, "a<|endoftext|>b  \x1c '\x85s 日本🎉" + "z" * 5000, "", "")], docs.schema)
    both = docs.unionByName(extra)
    want = []
    for r in both.collect():
        ids = t.encode(r.text or "", add_special_tokens=False).ids
        want.append((r.doc_id, len(ids), hashlib.sha256(",".join(map(str, ids)).encode()).hexdigest(), hashlib.sha256(t.decode(ids, skip_special_tokens=False).encode()).hexdigest()))
    assert rows_of(bpe.token_digests(spark, both)) == sorted(want, key=str)
    back = bpe.decode_ids(spark, bpe.encode_ids(spark, both, bpe.default_vocabulary()), bpe.default_vocabulary())
    assert sorted(r.text for r in back.collect()) == sorted(r.text or "" for r in both.collect())


def quality_rule(rows, labels):
    """Base counts, score and verdict of every text, from the definition, word by word."""
    from collections import Counter, defaultdict

    def bucket(*ws):
        h = np.array([textkit.Words(np.frombuffer(w.encode(), np.uint8), np.array([0, len(w.encode())])).hash[0] for w in ws])
        return int((h if len(ws) == 1 else textkit.windows(h, 2))[0] >> np.uint64(50))

    feats = [Counter([bucket(x) for x in w] + [bucket(*x) for x in zip(w, w[1:], strict=False)]) for w in (words(t) for _, t in rows)]
    said = defaultdict(set)
    for i, q in labels:
        if i is not None and q is not None:
            said[i].add(q)
    kind = {i: min(q) for i, q in said.items() if len(q) == 1}

    def ratio(which):
        raw, good = Counter(), Counter()
        for (i, _), f in zip(rows, feats, strict=True):
            raw += f
            if which(i):
                good += f
        if not good:
            return lambda b: 0.0
        g, r = sum(good.values()) + quality.BUCKETS, sum(raw.values()) + quality.BUCKETS
        return lambda b: math.log((good[b] + 1) / g) - math.log((raw[b] + 1) / r)

    def score(f, rule):
        return round(sum(n * rule(b) for b, n in f.items()) / max(sum(f.values()), 1), 9)

    half = {i: int(quality.half_of(np.array([i]))[0]) for i in kind}
    others = [ratio(lambda i, h=h: kind.get(i) == 1 and half[i] != h) for h in (0, 1)]
    held = [(score(f, others[half[i]]), kind[i]) for (i, t), f in zip(rows, feats, strict=True) if i in kind and len(words(t)) >= 50]
    cut = -math.inf
    if {q for _, q in held} == {0, 1}:
        values = sorted({s for s, _ in held})
        costs = [quality.GOOD_WEIGHT * sum(q == 1 and s < v for s, q in held) + sum(q == 0 and s >= v for s, q in held) for v in [*values, math.inf]]
        k = costs.index(min(costs))
        cut = -math.inf if k in (0, len(values)) else (values[k - 1] + values[k]) / 2
    every = ratio(lambda i: kind.get(i) == 1)
    out = []
    for (i, t), f in zip(rows, feats, strict=True):
        w = words(t)
        tri = [tuple(w[k : k + 3]) for k in range(len(w) - 2)]
        many = Counter(tri)
        rep = {k + j for k, x in enumerate(tri) if many[x] > 1 for j in range(3)}
        seen, dup = set(), 0
        for line in (t or "").split("\n"):
            dup += line in seen
            if words(line):
                seen.add(line)
        failed = len(w) < 50 or 100 * len(rep) > 50 * len(w)
        s = score(f, every)
        out.append((i, len(w), sum(map(len, w)), len(re.findall(r"[#*$%&|<>]", t or "")), dup, len(rep), failed, s, not failed and s >= cut))
    return out


def near(got, want):
    """Rows equal but for the last digits of sums of logarithms."""
    got, want = sorted(got, key=lambda r: str(r[:7])), sorted(want, key=lambda r: str(r[:7]))
    return len(got) == len(want) and all(g[:7] == w[:7] and g[8] == w[8] and abs(g[7] - w[7]) < 2e-9 for g, w in zip(got, want, strict=True))


def test_quality(spark, docs):
    labels = [(5, 1), (11, 0), (9, None), (None, 1), (5, 1)]
    frame = spark.createDataFrame([(*x, 0) for x in labels], "doc_id long, quality int, toxic int")
    model = quality.fit(spark, docs, frame)
    assert near([tuple(r) for r in quality.judge(spark, docs, model).collect()], quality_rule(pairs(), labels))
    assert quality.cut_point([(-1.0, 0, 5), (0.0, 1, 9)]) == -0.5 and quality.cut_point([(0.0, 1, 3)]) == -np.inf


def test_quality_counts_every_label(spark, docs, monkeypatch):
    """More labels than are broadcast at once take more scans and leave the model as it is."""
    rows = pairs()
    frame = spark.createDataFrame([(d, k % 2, 0) for k, (d, _) in enumerate(rows) if d is not None], "doc_id long, quality int, toxic int").distinct()
    n = quality._labelled(frame).count()
    assert n > 4
    whole = quality.fit(spark, docs, frame)
    monkeypatch.setattr(quality, "LABELS_AT_ONCE", 3)
    monkeypatch.setattr(quality, "MOST_LABELLED", 3, raising=False)
    parts = list(quality._parts(quality._labelled(frame)))
    assert len(parts) > 1 and sum(len(ids) for ids, _ in parts) == n
    again = quality.fit(spark, docs, frame)
    assert np.array_equal(whole.ratio, again.ratio) and whole.threshold == again.threshold


def test_distributed_cut_is_the_cut(spark):
    r = random.Random(5)
    for k in range(6):
        scored = [(round(r.uniform(-0.01, 0.01), 4 + k % 2), r.randrange(2 if k else 1), r.randrange(1, 4)) for _ in range(120)] + [(0.5, 1, 50), (-0.5, 0, 400)] * (k % 2)
        got = quality.cut_of(spark.createDataFrame([(q, s, c) for s, q, c in scored], "q int, s double, c long"))
        assert got == quality.cut_point(scored)


def test_quality_verdicts_against_the_rule(spark):
    d = "/root/testdata/sf0.001"
    docs = spark.read.parquet(f"{d}/documents.parquet")
    labels = spark.read.parquet(f"{d}/labels.parquet")
    model = quality.fit(spark, docs, labels)
    rows = [(r.doc_id, r.text) for r in docs.collect()]
    want = quality_rule(rows, [(r.doc_id, r.quality) for r in labels.collect()])
    assert near([tuple(r) for r in quality.judge(spark, docs, model).collect()], want)
    kept = {r.doc_id for r in quality.keep_good(spark, docs, model).collect()}
    assert kept == {w[0] for w in want if w[8]} and 0 < len(kept) < len(rows)


def test_warc(spark, tmp_path):
    big = "é" * 80
    pages = spark.createDataFrame([(3, "http://a/ü x", big, 1), (1, None, big, 1), (2, "u", None, 1), (4, "u", "short", 1), (5, "u", "short", 1), (None, "u", big, 1)], "page_id long, url string, html string, block int")
    got = {r.page_id: r for r in warc.round_trip(spark, pages).collect()}
    assert got[1].record_type == "response" and got[3].refers_to == 1 and got[3].payload_bytes == 160 and got[None].record_type == "revisit"
    assert got[2].payload_bytes == 0 and got[4].record_type == got[5].record_type == "response"
    data = warc.member(warc.record("response", 1, "u", b"abc", hashlib.sha256(b"abc").hexdigest(), None))
    assert [ok for *_, ok in warc.read_records(data + warc.empty_member())] == [True]
    with pytest.raises(ValueError):
        list(warc.read_records(data[:-9]))


def test_chat(spark):
    t = spark.createDataFrame([(1, 0, "ann", "hi", 0), (1, 1, "bob", None, 0), (1, 1, None, "yo", 0), (None, 0, "ann", "x", 0)], "conv_id long, turn int, role string, text string, salt int")
    seg = chat.rotate(t)
    assert seg.count() == 3 * 3 + 1
    for r in seg.collect():
        learned = r.segment[r.learn_from : r.learn_to]
        assert learned == ("" if r.speaker != r.perspective else r.segment.split("\n", 1)[1].rstrip("\n"))
    d = chat.render(t).where("conv_id = 1 and perspective = 'ann'").first()
    start, stop = map(int, d.masks.split(":"))
    assert d.dialogue[start:stop] == "hi<|im_end|>" and d.dialogue.count("<|im_start|>") == 3


def test_chat_of_hot_and_long_conversations(spark):
    rows = [(1, k, "ann" if k % 2 else "bob", f"t{k} é", "x") for k in range(300)] + [(1, 7, "ann", "t7 é", "x")] * 2 + [(2, None, None, None, "x"), (2, None, "bob", "", "x")]
    t = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string, conv string")

    def want(conv, who, part):
        inside = sorted((r for r in rows if r[0] == conv and (-1 if r[1] is None else r[1]) // 64 == part), key=lambda r: (r[1] is not None, r[1] or 0, r[2] or "unknown", r[3] or ""))
        text, masks = "", []
        for r in inside:
            speaker = r[2] or "unknown"
            head = "<|im_start|>assistant\n" if speaker == who else f"<|im_start|>user name={speaker}\n"
            if speaker == who:
                masks.append(f"{len(text) + len(head)}:{len(text) + len(head) + len(r[3] or '') + 10}")
            text += head + (r[3] or "") + "<|im_end|>\n"
        return text, ",".join(masks)

    for salt_rows in (20_000, 50):
        got = chat.render(t, salt_rows=salt_rows).collect()
        assert len(got) == 2 * 5 + 2
        for r in got:
            assert (r.dialogue, r.masks) == want(r.conv_id, r.perspective, r.part)
    assert chat.render(t.limit(0)).count() == 0
    long = spark.createDataFrame([(1, 1, "a", "x" * 300_000)], "conv_id long, turn long, role string, text string")
    assert len(chat.render(long).first().dialogue) == 300_000 + len("<|im_start|>assistant\n<|im_end|>\n")


def test_line_templates(spark, docs):
    got = {(r.doc_id, r.n_lines): r for r in line_templates.drop_recurring(spark, docs).collect()}
    assert got[13, 2].n_dropped == 1 and got[13, 2].text == "x"
    assert got[12, 3].n_dropped == 1 and got[5, 2].n_dropped == 0 and got[0, 0].text is None and got[1, 1].text == ""


def template_rule(rows, min_docs=3, depth=3):
    """The rule of the operator, line by line: what is kept of each text."""
    from collections import defaultdict

    def form(line):
        line = re.sub(r"[\s\x0B]+", " ", line).strip()
        return " ".join("<*>" if re.search("[0-9]", t) else t for t in line.split(" "))

    docs_of, leaf_forms = defaultdict(set), defaultdict(set)
    for n, (i, t) in enumerate(rows):
        for line in (t or "").split("\n"):
            if f := form(line):
                docs_of[f].add(("null", None) if i is None else ("id", i))
                ts = f.split(" ")
                leaf_forms[len(ts), tuple(ts[:depth])].add(f)
    template = {}
    for leaf, fs in leaf_forms.items():
        if len(fs) == 1 or sum(len(docs_of[f]) for f in fs) < min_docs:
            template |= {f: f for f in fs}
            continue
        weight, total = defaultdict(int), sum(len(docs_of[f]) for f in fs)
        for f in fs:
            for p, tok in enumerate(f.split(" ")):
                weight[p, tok] += len(docs_of[f])
        for f in fs:
            lit = tuple(tok if p < depth or (weight[p, tok] >= min_docs and 10 * weight[p, tok] >= total) else None for p, tok in enumerate(f.split(" ")))
            template[f] = (leaf, lit) if 2 * sum(x is not None for x in lit) >= len(lit) else f
    group = defaultdict(set)
    for f, t in template.items():
        group[t] |= docs_of[f]
    out = []
    for i, t in rows:
        if t is None:
            out.append((i, None, 0, 0))
            continue
        lines, keep = t.split("\n"), []
        for line in lines:
            f = form(line)
            g = group[template[f]] if f else ()
            first = min((x[1] for x in g if x[1] is not None), default=None)
            if len(g) < min_docs or (i is not None and i == first) or (first is None and i is None):
                keep.append(line)
        out.append((i, "\n".join(keep), len(lines), len(lines) - len(keep)))
    return sorted(out, key=str)


def test_line_templates_against_the_rule(spark):
    r = random.Random(12)
    fields = ["north", "south", "east", "west", "up", "down"]
    rows = []
    for i in range(60):
        lines = [f"user {r.randrange(99)} logged in from {r.choice(fields)} gate", f"session closed by {r.choice(fields)}", prose(6, 900 + i), "", "  \t", "exactly this footer"]
        r.shuffle(lines)
        rows.append((i if i % 17 else None, "\n".join(lines[: r.randrange(1, 7)])))
    rows += [(70, None), (71, ""), (72, "\n\n"), (73, "w " * 20_000 + "\nexactly this footer"), (74, "x1 " * 9)]
    names = "n_lines long, n_dropped string, _id long, _copy long, _dropped long, _c long, _cut string, own long, leaf long"
    d = spark.createDataFrame([(*x, 7, "d", 1, 2, 3, 4, "c", 5, 6) for x in rows], "doc_id long, text string, " + names)
    out = line_templates.drop_recurring(spark, d)
    assert out.columns == [*d.columns, "n_lines_", "n_dropped_"]
    got = out.collect()
    assert sorted(((g.doc_id, g.text, g.n_lines_, g.n_dropped_) for g in got), key=str) == template_rule(rows)
    assert all((g.n_lines, g.n_dropped, g._id, g._cut, g._c, g.own) == (7, "d", 1, "c", 4, 5) for g in got)


def test_more_documents_do_not_bring_a_template_back(spark):
    """A field of 40 words: every word reaches three documents in the larger corpus, and the lines still go."""
    r = random.Random(6)
    field = [v + c for v in VOCAB[:-1] for c in "abcdef"]
    line = lambda: f"parcel left the hall {r.choice(field)} with {r.choice(field)}"
    many = [(i, line()) for i in range(1200)]
    for n in (100, 300, 1200):
        d = spark.createDataFrame(many[:n], "doc_id long, text string")
        got = {r.doc_id: r.n_dropped for r in line_templates.drop_recurring(spark, d).collect()}
        assert got == {i: int(i > 0) for i in range(n)}


def backoff_rule(rows):
    from collections import Counter

    ws = [(i, words(t)) for i, t in rows]
    c = Counter(tuple(w[i - n + 1 : i + 1]) for _, w in ws for i in range(len(w)) for n in (1, 2, 3) if i - n + 1 >= 0)
    total = sum(len(w) for _, w in ws)

    def value(w, i):
        out, n = 0.0, min(i + 1, 3)
        while n > 1:
            g = tuple(w[i - n + 1 : i + 1])
            if c[g] >= 2:
                return out + math.log(c[g] / c[g[:-1]])
            out, n = out + math.log(0.4), n - 1
        return out + math.log(c[(w[i],)] / total)

    return c, sorted(((i, len(w), sum(value(w, k) for k in range(len(w)))) for i, w in ws), key=str)


def test_backoff_scores(spark, docs, tmp_path):
    # null ids and texts, empty and long texts, repeated rows, other columns
    rows = [*pairs(), (5, BASE), (None, None), (90, "same " * 30_000)]
    d = spark.createDataFrame([(*r, "x") for r in rows], "doc_id long, text string, n_words string").repartition(3)
    counts, want = backoff_rule(rows)
    d.write.parquet(str(tmp_path / "d"))
    for got in (backoff_lm.backoff_scores(spark, d), backoff_lm.scores_by_rows(spark.read.parquet(str(tmp_path / "d")))):
        got = sorted(((r.doc_id, r.n_words, r.log_score) for r in got.collect()), key=lambda r: str(r[:2]))
        want.sort(key=lambda r: str(r[:2]))
        assert [g[:2] for g in got] == [w[:2] for w in want]
        by = lambda x: sorted(v for *_, v in x)
        assert all(abs(g - w) < 1e-3 + 1e-9 * abs(w) for g, w in zip(by(got), by(want), strict=True))
    table = backoff_lm.count_tables(spark, d).collect()
    assert sorted(r.n for r in table) == sorted(counts.values()) and len({r.gram for r in table}) == len(table)


def test_words_that_share_40_bits_keep_their_counts(spark):
    # the hashes of each pair agree in the low 40 bits and in the range of the smallest tables
    for a, b in (("dysyka", "irnxhc"), ("kelytb", "jvhqmc")):
        d = spark.createDataFrame([(1, f"{a} same same"), (2, b)], "doc_id long, text string")
        got = {r.doc_id: r.log_score for r in backoff_lm.backoff_scores(spark, d).collect()}
        assert got[2] == round(np.log(1 / 4), 6)


def test_whole_hashes_travel(spark):
    r = np.random.default_rng(1)
    for h in (np.zeros(0, np.uint64), np.array([0, 1, 2**64 - 1], np.uint64), np.sort(r.integers(0, 2**64, 5000, np.uint64))):
        assert exchange.unpack64(exchange.pack64(h)).tolist() == h.tolist()
    n = np.array([1, 2, 300, 2**31], np.uint32)
    assert exchange.unplanes(exchange.planes(n), np.uint32).tolist() == n.tolist()


def test_empty_tables(spark, docs):
    none = docs.where("doc_id = -1")
    labels = spark.createDataFrame([], "doc_id long, quality int, toxic int")
    bench = spark.createDataFrame([], "item_id long, text string")
    for df in (jaccard_join.jaccard_classes(spark, none), seed_extend.dedup_spans(spark, none), suffix_dedup.remove_repeats(spark, none), backoff_lm.backoff_scores(spark, none), line_templates.drop_recurring(spark, none), bpe.token_digests(spark, none), quality.judge(spark, none, quality.fit(spark, none, labels)), decontamination.contamination(spark, none, bench)):
        assert df.count() == 0
    turns = spark.createDataFrame([], "conv_id long, turn long, role string, text string")
    pages = spark.createDataFrame([], "page_id long, url string, html string")
    assert chat.rotate(turns).count() == chat.render(turns).count() == 0
    assert warc.round_trip(spark, pages).count() == 0
    assert backoff_lm.count_tables(spark, none).count() == backoff_lm.scores_by_rows(none).count() == 0


def test_long_pages_come_back(spark):
    big = "<p>é</p>" * 400_000
    pages = spark.createDataFrame([(2, "u", big), (1, "v", big), (3, "w", "")], "page_id long, url string, html string")
    got = {r.page_id: r for r in warc.round_trip(spark, pages).collect()}
    assert got[2].payload_bytes == len(big.encode()) and got[2].refers_to == 1 and got[1].record_type == "response"
    assert got[2].payload_digest == hashlib.sha256(big.encode()).hexdigest()


def pipeline_rule(rows, labels, bench):
    """The five stages, each from its definition, over (doc_id, text)."""
    from tokenizers import Tokenizer

    verdict = quality_rule(rows, labels)
    rows = [r for r, v in zip(rows, verdict, strict=True) if v[8]]
    rows = [(i, t) for i, t, *_ in template_rule(rows)]

    def shingles(t):
        w = words(re.sub("[A-Z]", lambda m: m[0].lower(), t or ""))
        return {tuple(w[i : i + 5]) for i in range(len(w) - 4)} if len(w) >= 5 else ({tuple(w)} if w else set())

    sets = [shingles(t) for _, t in rows]
    group = list(range(len(rows)))

    def root(i):
        while group[i] != i:
            i = group[i]
        return i

    for i in range(len(rows)):
        for j in range(i):
            x, y = sets[i], sets[j]
            if None not in (rows[i][0], rows[j][0]) and (rows[i] == rows[j] or (x and y and 100 * len(x & y) >= 80 * len(x | y))):
                group[max(root(i), root(j))] = min(root(i), root(j))
    copy = [xxhash.xxh64_intdigest((t or "").encode(), 42) for _, t in rows]
    first = {}
    for k, (i, _) in enumerate(rows):
        if i is not None:
            rank = (i, copy[k] - (copy[k] >> 63 << 64))
            first[root(k)] = min(first.get(root(k), (rank, k)), (rank, k))
    rows = [r for k, r in enumerate(rows) if r[0] is None or first[root(k)][1] == k]
    rows = [(i, t) for i, t in rows if not contaminated_rule(bench, t)[3]]
    t9 = Tokenizer.from_file(bpe.default_vocabulary())
    out = []
    for i, t in rows:
        ids = t9.encode(t or "", add_special_tokens=False).ids
        out.append((i, len(ids), hashlib.sha256(",".join(map(str, ids)).encode()).hexdigest(), hashlib.sha256(t9.decode(ids, skip_special_tokens=False).encode()).hexdigest()))
    return sorted(out, key=str)


def test_pipeline_against_the_rules(spark, tmp_path):
    import corpus_pipeline as p

    src = "/root/testdata/sf0.001"
    docs = spark.read.parquet(f"{src}/documents.parquet")
    bench = spark.read.parquet(f"{src}/benchmark.parquet")
    item = max((r.text for r in bench.collect()), key=len)
    some = [r.text for r in docs.where("n_chars > 600").limit(3).collect()]
    more = [(None, some[0], "n", "s", 1), (7, some[1], "n", "s", 1), (7, some[1], "m", "s", 1), (7, prose(80, 31), "n", "s", 1), (9001, None, "n", None, None), (9002, "", "n", "s", 0), (9003, prose(60, 33) + " " + item, "n", "s", 1), (9004, prose(4000, 35), "n", "s", 1)]
    more += [(9010 + k, prose(70, 40 + k) + "\nsubscribe to our letter no 1" + str(k), "n", "s", 1) for k in range(4)]
    docs.unionByName(spark.createDataFrame(more, docs.schema)).withColumn("_copy", F.lit(1)).withColumn("node", F.lit("x")).repartition(3).write.parquet(f"{tmp_path}/documents.parquet")
    for t in ("labels", "benchmark"):
        spark.read.parquet(f"{src}/{t}.parquet").write.parquet(f"{tmp_path}/{t}.parquet")
    rows = [(r.doc_id, r.text) for r in spark.read.parquet(f"{tmp_path}/documents.parquet").collect()]
    want = pipeline_rule(rows, [(r.doc_id, r.quality) for r in spark.read.parquet(f"{src}/labels.parquet").collect()], [(r.item_id, r.text) for r in bench.collect()])
    assert rows_of(p.run(spark, str(tmp_path)).select("doc_id", "n_tokens", "ids_sha256", "decoded_sha256")) == want and len(want) > 50


def test_pipeline_of_nothing(spark, tmp_path):
    import corpus_pipeline as p

    for t in ("documents", "labels", "benchmark"):
        spark.read.parquet(f"/root/testdata/sf0.001/{t}.parquet").limit(0).write.parquet(f"{tmp_path}/{t}.parquet")
    assert p.run(spark, str(tmp_path)).count() == 0


def test_pipeline_stages(spark):
    import corpus_pipeline as p

    d = "/root/testdata/sf0.001"
    docs = spark.read.parquet(f"{d}/documents.parquet")
    good = p.quality_rules(spark, docs, d)
    verdict = quality.judge(spark, docs, quality.fit(spark, docs, spark.read.parquet(f"{d}/labels.parquet")))
    assert good.columns == docs.columns and good.count() == verdict.where("kept").count()
    out = p.near_duplicates(spark, docs, d)
    classes = jaccard_join.jaccard_classes(spark, docs)
    assert sorted(r[0] for r in out.select("doc_id").collect()) == sorted(r[0] for r in classes.select("component_id").distinct().collect())
    assert p.run(spark, d).where(F.col("n_tokens") > 0).count() > 0


def test_one_of_each_class_stays(spark):
    a, b, c = prose(40, 70), prose(40, 71), prose(40, 72)
    rows = [(5, a, "x"), (5, b, "y"), (5, b, "w"), (3, a, "z"), (9, c, "q"), (9, c + " more", "q"), (None, a, "n"), (None, a, "n"), (7, None, "e"), (7, "", "f"), (8, None, "g")]
    d = spark.createDataFrame(rows, "doc_id long, text string, node string").withColumn("copy", F.create_map(F.lit(1), F.lit(2)))
    kept = jaccard_join.keep_one(spark, d)
    assert kept.columns == d.columns
    # of rows equal in id and text the smallest stays, an empty text counting as none
    left = sorted(((r.doc_id, r.text, r.node) for r in kept.collect()), key=str)
    assert left == sorted([(5, b, "w"), (3, a, "z"), (9, c, "q") if left_is(kept, c) else (9, c + " more", "q"), (None, a, "n"), (None, a, "n"), (7, None, "e"), (8, None, "g")], key=str)
    united = {(r.doc_id, r.n_shingles): r.component_id for r in jaccard_join.jaccard_classes(spark, d).collect()}
    assert united[5, 36] == 3 and united[3, 36] == 3 and united[9, 36] == 9


def left_is(kept, text):
    return kept.where(F.col("text") == text).count() == 1


def test_empty_keeps_nothing(spark, docs):
    assert jaccard_join.keep_one(spark, docs.where("doc_id = -1")).count() == 0


def test_copy_is_the_hash_of_the_text(spark):
    import xxhash

    for t in ("", "a", "é" * 50, "x" * 1000):
        h = xxhash.xxh64_intdigest(t.encode(), 42)
        assert spark.range(1).select(F.xxhash64(F.lit(t))).first()[0] == h - (h >> 63 << 64)
