"""The training-data operators against brute force, on small inputs with nulls, ties, copies and empty tables."""

import hashlib
import io
import itertools
import random
import re
import zipfile
import zlib
from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

from netquery.llm import brown_lm, decontam, graph, jaccard_rtree, lang_gru, line_dedup, packing, queries, sharding, topk_blocks, url_filter, warc_zip

DOCS = "doc_id long, text string, lang string, source string, n_chars long, row string, key string"


def documents(spark, texts, langs=None):
    """Extra columns have names that the operators use inside."""
    return spark.createDataFrame([(i, t, (langs or {}).get(i, "en"), "s", len(t or ""), "r", "k") for i, t in texts], DOCS)


def prose(rng, n, words):
    return " ".join(rng.choice(words) for _ in range(n))


@pytest.fixture(scope="module")
def texts():
    rng = random.Random(7)
    words = [a + b for a in ("Al", "be", "cor", "du", "em") for b in ("ta", "nor", "si", "vex", "lo", "mi")]
    out = [prose(rng, rng.randrange(30, 80), words) for _ in range(25)]
    near = out[0].split()
    near[3] = "changed"
    line = "a line that many documents share, Really"
    out += [out[0], out[0], " ".join(near), None, "", "short one", "SHORT one", "  \t\n", out[1] + "\n" + line, out[2] + "\n  " + line.upper() + "\t\n" + line, line, line + "\nend"]
    out += ["x" * 5000, "é" * 30 + "\n" + "é" * 30, prose(rng, 4000, words)]
    return list(enumerate(out))


@pytest.fixture(scope="module")
def docs(spark, texts):
    return documents(spark, texts + [(None, "no id"), (3, texts[3][1])])


@pytest.fixture(scope="module")
def empty(spark):
    return documents(spark, [])


def test_shards(spark, docs, empty, texts):
    rows = sharding.shard_documents(docs, 4).collect()
    assert len(rows) == docs.count()
    sizes, total = Counter(), sum(r["size"] for r in rows)
    for shard, own in itertools.groupby(sorted(rows, key=lambda r: (r["shard"], r["slot"])), key=lambda r: r["shard"]):
        own = list(own)
        assert [r["slot"] for r in own] == list(range(len(own)))
        sizes[shard] = sum(r["size"] for r in own)
    most = max(r["size"] for r in rows)
    assert all(abs(b - total / 4) <= most for b in sizes.values())
    text = dict(texts)
    assert all(r["text_crc32"] == zlib.crc32((text[r["doc_id"]] or "").encode()) and r["size"] == len((text[r["doc_id"]] or "").encode()) + 8 for r in rows if r["doc_id"] is not None)
    assert sharding.shard_documents(empty).count() == 0
    copies = documents(spark, [(i, "the same text") for i in range(500)])
    held = Counter(r["shard"] for r in sharding.shard_documents(copies, 5).collect())
    assert set(held.values()) == {100}


def test_archives(spark):
    big = "<p>" + "x" * 1200 + "</p>"
    pages = [(9, "http://a/\r\nX: y\x00", "odd url"), (10, "http://a/?q=\u2028 b", "odder"), (1, "http://a/", big), (5, None, big), (3, "http://b/é", big), (4, "http://c/", "small"), (6, "http://d/", "small"), (7, "http://e/", None), (None, "http://f/", big), (8, "u", "é" * 700)]
    df = spark.createDataFrame(pages, "page_id long, url string, html string")
    got = {r["page_id"]: r for r in warc_zip.round_trip(df).collect()}
    assert len(got) == len(pages)
    for i, _, html in pages:
        data = (html or "").encode()
        assert got[i]["payload_bytes"] == len(data) and got[i]["payload_digest"] == hashlib.sha1(data).hexdigest()
        head = 5 if html == big and i != 5 else None
        assert (got[i]["record_type"], got[i]["refers_to"]) == ("response" if head is None else "revisit", head)
    assert got[9]["url"] == "http://a/%0D%0AX: y%00" and got[10]["url"] == "http://a/?q=\u2028 b"
    assert warc_zip.round_trip(df.limit(0)).count() == 0
    twice = [(5, "u", big, "r"), (5, "u", big, "r"), (2, "v", big, "s")]
    rows = warc_zip.round_trip(spark.createDataFrame(twice, "page_id long, url string, html string, payload string")).collect()
    assert Counter((r["page_id"], r["record_type"], r["refers_to"]) for r in rows) == {(5, "response", None): 2, (2, "revisit", 5): 1}


def test_zip64_directory():
    packed = io.BytesIO()
    with zipfile.ZipFile(packed, "w") as z:
        for name, how in (("stored", zipfile.ZIP_STORED), ("packed", zipfile.ZIP_DEFLATED)):
            info = zipfile.ZipInfo(name)
            info.compress_type = how
            with z.open(info, "w", force_zip64=True) as out:
                out.write(b"data of " + name.encode())
    data = packed.getvalue()
    # the same directory told by a ZIP64 end record: counts and offset of the plain one are full
    at = data.rindex(warc_zip.END)
    import struct

    count, size, offset = struct.unpack_from("<H2I", data, at + 10)
    end64 = warc_zip.END64 + struct.pack("<Q2H2I4Q", 44, 45, 45, 0, 0, count, count, size, offset)
    locator = warc_zip.LOCATOR64 + struct.pack("<IQI", 0, at, 1)
    wide = data[:at] + end64 + locator + warc_zip.END + struct.pack("<4H2IH", 0, 0, 0xFFFF, 0xFFFF, 0xFFFFFFFF, 0xFFFFFFFF, 0)
    for source in (data, wide):
        members = warc_zip.zip_members(io.BytesIO(source), len(source))
        assert set(members) == {"stored"}
        start, length = members["stored"]
        assert source[start : start + length] == b"data of stored"


def test_language_model(spark, docs, empty, texts):
    got = brown_lm.held_out_scores(docs, core=20, words=40, head=60, classes=4).collect()
    tok = lambda t: (t or "").encode().lower().split() + [b"\n"]
    rows = texts + [(None, "no id"), (3, texts[3][1])]
    held = lambda i: i is not None and zlib.crc32(str(i).encode()) % 5 == 1
    count = Counter(w for i, t in rows if not held(i) for w in tok(t))
    n, v = sum(count.values()), len(count)
    base = Counter((i, len(tok(t)), round(sum(np.log10((count[w] + 0.5) / (n + 0.5 * (v + 1))) for w in tok(t)), 6), held(i)) for i, t in rows)
    assert Counter((r["doc_id"], r["n_tokens"], round(r["base_score"], 6), r["held_out"]) for r in got) == base
    assert all(r["train_tokens"] == n and r["score"] < 0 for r in got)
    assert brown_lm.held_out_scores(empty).count() == 0


def test_language_model_sums_to_one(spark, docs):
    training = docs.filter("doc_id is not null")
    counts = brown_lm.count_words(training).persist()
    m = brown_lm.fit(training, counts, core=10, words=20, head=25, classes=3)
    steps = 10 ** m.steps.reshape(3, 3)
    assert np.allclose(steps.sum(axis=1), 1)
    mass = np.zeros(3)
    for r in counts.collect():
        k = m.klass[m.numbering.of([bytes(r["word"])])[0]]
        mass[k] += (r["c"] + m.delta) / 10 ** m.scale[k]
    assert np.allclose(mass + m.delta / 10**m.scale, 1)


def test_scores_equal_brute_force_after_a_shuffle(spark):
    """n_tokens, n_known and score from the model's own tables; documents come out of a shuffle that is coalesced."""
    rng = random.Random(3)
    words = [f"{c}{i}" for c in "abc" for i in range(60)]
    rows = [(i, prose(rng, rng.randrange(0, 90), words) + f" only{i}") for i in range(300)] + [(None, "a1 b2 only5"), (7, "again c3")] + [(11, "twice a1")] * 3
    df = documents(spark, rows)
    old = {k: spark.conf.get(k) for k in ("spark.sql.adaptive.advisoryPartitionSizeInBytes", "spark.sql.adaptive.coalescePartitions.parallelismFirst")}
    spark.conf.set("spark.sql.adaptive.advisoryPartitionSizeInBytes", "200k")
    spark.conf.set("spark.sql.adaptive.coalescePartitions.parallelismFirst", "false")
    try:
        held = F.col("doc_id") % 5 == 1
        training = df.filter(~F.coalesce(held, F.lit(False)))
        counts = brown_lm.count_words(training).persist()
        m = brown_lm.fit(training, counts, core=20, words=80, head=120, classes=5)
        got = brown_lm.score(df.repartition("doc_id"), counts, m, held).collect()
    finally:
        for k, v in old.items():
            spark.conf.set(k, v)
    count = {bytes(r["word"]): r["c"] for r in counts.collect()}
    steps = m.steps.reshape(5, 5)
    want = Counter()
    for i, t in rows:
        tok = t.encode().lower().split() + [b"\n"]
        k = m.klass[m.numbering.of(tok)]
        total = sum(steps[a, b] for a, b in zip([m.klass[m.numbering.rank[b"\n"]], *k[:-1]], k, strict=True))
        total += sum(np.log10(count.get(w, 0) + m.delta) - m.scale[c] for w, c in zip(tok, k, strict=True))
        want[i, len(tok), sum(w in count for w in tok), round(float(total), 6)] += 1
    assert Counter((r["doc_id"], r["n_tokens"], r["n_known"], round(r["score"], 6)) for r in got) == want


def test_scores_of_a_block_of_one_document(spark):
    """A partition that holds one document is a block of its own, and so is a text that fills a block."""
    rows = [(i, f"a{i} b c only{i}") for i in range(5)] + [(5, "a1 b " * 30_001)]
    training = documents(spark, rows)
    counts = brown_lm.count_words(training).persist()
    m = brown_lm.fit(training, counts, core=4, words=6, head=8, classes=2)
    got = [r for row in rows for r in brown_lm.score(documents(spark, [row]).coalesce(1), counts, m).collect()]
    assert [(r["doc_id"], r["n_tokens"], r["n_known"]) for r in got] == [(i, n, n) for i, n in ((i, len(t.split()) + 1) for i, t in rows)]
    whole = {r["doc_id"]: r["score"] for r in brown_lm.score(training.coalesce(1), counts, m).collect()}
    assert np.allclose([whole[r["doc_id"]] for r in got], [r["score"] for r in got])


def test_slices_hold_all_bigrams(spark, docs):
    """Class bigrams, gains and the exchange over slices against the whole matrix."""
    training = docs.filter("doc_id is not null")
    counts = brown_lm.count_words(training).persist()
    top = [bytes(r["word"]) for r in counts.orderBy(F.desc("c"), "word").collect()]
    words, classes = len(top) - 3, 4
    run = [w for r in training.select("text").collect() for w in brown_lm.tokens((r["text"] or "").encode())]
    rank = {w: min(i, words) for i, w in enumerate(top)}
    square = np.zeros((words + 1, words + 1))
    np.add.at(square, ([rank[w] for w in [b"\n", *run[:-1]]], [rank[w] for w in run]), 1)
    table = brown_lm.bigram_slices(training, spark.sparkContext.broadcast(brown_lm.Numbering(top)), words, 3, flush=500)
    got = brown_lm._core_square(table, words, words, 3, len(run))
    assert (got.sum(axis=0) == square.sum(axis=0)).all()  # documents may come in another order
    k = np.arange(words) % classes
    own = np.append(k, classes)
    between = np.zeros((classes + 1, classes + 1))
    np.add.at(between, (own[:, None], own[None, :]), got)
    assert np.allclose(brown_lm._round(table, own, None, np.zeros(words, bool), words, 3, classes + 1, len(run), 0.0)[0], between)
    for w in (0, 3, words - 1):
        to, fro = np.bincount(own, got[w], classes + 1), np.bincount(own, got[:, w], classes + 1)
        to[own[w]] -= got[w, w]
        fro[own[w]] -= got[w, w]
        gain = brown_lm.gains(to[None], fro[None], got[w, w][None], own[[w]], between)[0]
        rise = []
        for c in range(classes):
            moved, after = own.copy(), np.zeros_like(between)
            moved[w] = c
            np.add.at(after, (moved[:, None], moved[None, :]), got)
            rise.append(brown_lm._likelihood(after))
        assert np.allclose(np.array(rise) - rise[k[w]], gain[:classes] - gain[k[w]])
    start = np.full(words, classes)
    start[:5] = np.arange(5) % classes
    end, after = brown_lm.exchange_all(table, start, words, 3, classes, len(run), 1e-3)
    assert (end < classes).all() and brown_lm._likelihood(after) > brown_lm._likelihood(between)


def test_exchange_raises_likelihood():
    rng = np.random.default_rng(0)
    # two kinds of words that alternate: the two classes are found
    run = [rng.integers(0, 5) * 2 + (i % 2) for i in range(4000)]
    counts = np.zeros((11, 11))
    np.add.at(counts, (run[:-1], run[1:]), 1)
    k = brown_lm.exchange(counts, 2)
    assert len(set(k[::2])) == 1 and len(set(k[1::2])) == 1 and k[0] != k[1]


def test_exchange_ends_at_a_fixed_point():
    """A case that needs more than eight rounds: at the end no single move raises the likelihood."""
    rng, n, classes = np.random.default_rng(0), 120, 6
    share = 1 / np.arange(1, n + 2)
    run = rng.choice(n + 1, 6000, p=share / share.sum())
    counts = np.zeros((n + 1, n + 1))
    np.add.at(counts, (run[:-1], run[1:]), 1)

    def likelihood(k):
        own, between = np.append(k, classes), np.zeros((classes + 1, classes + 1))
        np.add.at(between, (own[:, None], own[None, :]), counts)
        x = lambda a: (a * np.log(np.maximum(a, 1e-300))).sum()
        return x(between) - x(between.sum(axis=0)) - x(between.sum(axis=1))

    k = brown_lm.exchange(counts, classes)
    end = likelihood(k)
    for w in range(n):
        for c in range(classes):
            moved = k.copy()
            moved[w] = c
            assert likelihood(moved) <= end + 1e-6


def test_lines(spark, docs, empty, texts):
    got = line_dedup.dedup_lines(docs)
    rows = texts + [(None, "no id"), (3, texts[3][1])]
    key = lambda x: "".join(c.lower() if "A" <= c <= "Z" else c for c in x.strip(" \t\n\x0b\x0c\r"))
    holders = {}
    for i, t in rows:
        for x in (t or "").split("\n"):
            if len(key(x)) >= 20:
                holders.setdefault(key(x), set()).add(i)
    want = Counter()
    for i, t in rows:
        lines = (t or "").split("\n")
        gone = [x for x in lines if len(holders.get(key(x), ())) >= 3 and i != max(h for h in holders[key(x)] if h is not None)]
        kept = [x for x in lines if x not in gone]
        want[i, len(lines), len(lines) - len(kept), "\n".join(kept)] += 1
    assert Counter((r["doc_id"], r["n_lines"], r["n_dropped"], r["text"] or "") for r in got.collect()) == want
    assert any(k[2] for k in want)
    assert {c for c in docs.columns} <= set(got.columns)
    assert line_dedup.dedup_lines(empty).count() == 0
    assert "ython" not in got._jdf.queryExecution().executedPlan().toString()


def test_line_runs_over_partitions(spark):
    """One line in most documents: its run crosses every partition."""
    line = "one very common line of the whole table"
    rows = [(i, f"{line}\nown text of the document number {i}") for i in range(300)]
    got = {r["doc_id"]: r["n_dropped"] for r in line_dedup.dedup_lines(documents(spark, rows)).collect()}
    assert got == {i: int(i != 299) for i in range(300)}


def test_decontamination(spark, docs, empty, texts):
    words = texts[24][1].split()
    items = [(1, " ".join(words[5:30])), (2, texts[7][1].upper()), (3, "short one"), (4, None), (5, "..."), (6, "short one"), (7, "nowhere in any text at all")]
    bench = spark.createDataFrame(items, "item_id long, text string")
    split = lambda t: re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", "".join(c.lower() if "A" <= c <= "Z" else c for c in t or ""))
    windows = {}
    for i, t in items:
        w = split(t)
        for s in range(max(1, len(w) - 12)) if w else ():
            windows.setdefault(tuple(w[s : s + 13]), set()).add(i)
    want = Counter()
    for i, t in texts + [(None, "no id"), (3, texts[3][1])]:
        w, hit, met = split(t), set(), set()
        for win, ids in windows.items():
            for s in range(len(w) - len(win) + 1):
                if tuple(w[s : s + len(win)]) == win:
                    hit |= set(range(s, s + len(win)))
                    met |= ids
        ids = ",".join(sorted(map(str, met)))
        want[i, len(w), len(hit), len(met), hashlib.sha256(ids.encode()).hexdigest(), bool(hit) and 20 * len(hit) >= len(w)] += 1
    cols = ("doc_id", "n_words", "n_hit", "n_items", "items_sha256", "contaminated")
    for block in (200_000, 3):
        got = decontam.judge(docs, bench, block=block)
        assert Counter(tuple(r[c] for c in cols) for r in got.collect()) == want
    assert "ython" not in got._jdf.queryExecution().executedPlan().toString()
    bad = documents(spark, [(None, " ".join(words[5:30])), (None, "no id"), (77, "clean words"), (77, texts[7][1]), (78, "clean words")])
    kept = Counter((r["doc_id"], r["text"]) for r in decontam.decontaminate(bad, bench).collect())
    assert kept == Counter([(None, "no id"), (77, "clean words"), (78, "clean words")])
    shuffled = decontam.judge(docs.repartition("doc_id"), bench, block=3)
    assert Counter(tuple(r[c] for c in cols) for r in shuffled.collect()) == want
    assert decontam.judge(empty, bench).count() == 0 and decontam.judge(docs, bench.limit(0)).filter("n_hit > 0").count() == 0


def components_by_force(rows):
    sets, parent = [], list(range(len(rows)))
    for _, t in rows:
        w = (t or "").encode().lower().split()
        sets.append({tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))} if w else set())

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for a, b in itertools.combinations(range(len(rows)), 2):
        if sets[a] and sets[b] and 100 * len(sets[a] & sets[b]) >= 75 * len(sets[a] | sets[b]):
            parent[find(a)] = find(b)
    groups = {}
    for x, (i, _) in enumerate(rows):
        groups.setdefault(find(x), []).append(i)
    name = {g: min((i for i in ids if i is not None), default=None) for g, ids in groups.items()}
    return Counter((i, len(sets[x]), name[find(x)]) for x, (i, _) in enumerate(rows))


@pytest.mark.parametrize(("cell", "leaf"), [(4096, 32), (16, 8)])
def test_near_duplicates(spark, docs, texts, cell, leaf):
    """Chains of near copies, copies, a big cluster with a changed tail, unrelated texts that share a passage."""
    rng = random.Random(5)
    words = [f"w{i}" for i in range(400)]
    rows = texts + [(None, "no id"), (3, texts[3][1])]
    base = [rng.choice(words) for _ in range(60)]
    for i in range(100, 150):
        own = list(base)
        for _ in range(rng.randrange(0, 4)):
            own[rng.randrange(60)] = rng.choice(words)
        rows.append((i, " ".join(own)))
    passage = prose(rng, 30, words)
    rows += [(i, prose(rng, 40, words) + " " + passage) for i in range(200, 260)]
    family = [rng.choice(words) for _ in range(90)]
    for i in range(300, 380):  # copies of one text that is not there: some pairs link, some don't
        own = list(family)
        for _ in range(rng.randrange(1, 5)):
            own[rng.randrange(90)] = rng.choice(words)
        rows.append((i if i % 7 else None, " ".join(own)))
    got = jaccard_rtree.near_duplicates(documents(spark, rows), cell=cell, leaf=leaf)
    assert Counter(tuple(r) for r in got.select("doc_id", "n_shingles", "component_id").collect()) == components_by_force(rows)


def test_near_duplicates_of_nothing(spark, empty):
    assert jaccard_rtree.near_duplicates(empty).count() == 0


def test_null_ids_link_and_bridge(spark):
    """A null id joins what it links; it never names a component that holds an id."""
    rng = random.Random(11)
    base = [f"w{rng.randrange(10**6)}" for _ in range(60)]
    change = lambda at: " ".join("x" + w if i in at else w for i, w in enumerate(base))
    rows = [(5, change([])), (None, change([59])), (7, "something else of a few words"), (None, None), (None, "all on its own and without an id"), (8, change([0])), (None, change([0, 59]))]
    got = jaccard_rtree.near_duplicates(documents(spark, rows))
    assert Counter(tuple(r) for r in got.select("doc_id", "n_shingles", "component_id").collect()) == components_by_force(rows)
    kept = jaccard_rtree.one_of_each(documents(spark, rows)).collect()
    assert Counter((r["doc_id"], r["text"]) for r in kept) == Counter([rows[0], rows[2], rows[3], rows[4]])


def test_members_of_a_family_meet_in_few_groups(spark):
    """Near copies share a hundred large groups; a pair that may link meets in a few of those that are searched."""
    rng = random.Random(3)
    rows = []
    for family, n in ((0, 400), (1000, 900)):
        for key in range(120):
            members = rng.sample(range(family, family + 50), rng.randrange(44, 51))
            rows += [(family + key, node, n, len(members), 1) for node in members]
    given = Counter()
    for members in itertools.groupby(rows, key=lambda r: r[0]):
        given.update(itertools.combinations(sorted(r[1] for r in members[1]), 2))
    least = {n: int(jaccard_rtree.needed(n, n, 75)) - -(-75 * n // 100) + 1 for n in (400, 900)}
    wanted = {(a, b) for (a, b), shared in given.items() if shared >= least[400 if a < 1000 else 900]}
    assert len(wanted) > 2000
    got = jaccard_rtree.needed_rows(spark.createDataFrame(rows, "key long, node long, n int, size long, m long"), 75).collect()
    met = Counter()
    at = lambda r: r["key"]
    for _, members in itertools.groupby(sorted(got, key=at), key=at):
        met.update(itertools.combinations(sorted(r["node"] for r in members), 2))
    assert wanted <= set(met) and max(met.values()) <= 10 and len(got) <= 10 * 100


def test_count_tree_loses_nothing():
    rng = np.random.default_rng(1)
    points = rng.poisson(0.5, (300, jaccard_rtree.GROUPS))
    points[100:200] = points[:100] + rng.poisson(0.05, (100, jaccard_rtree.GROUPS))
    sizes = points.sum(axis=1)
    want = set()
    for q in range(300):
        bound = np.minimum(points, points[q]).sum(axis=1)
        near = np.flatnonzero((bound >= jaccard_rtree.needed(sizes, sizes[q], 75)) & (100 * sizes >= 75 * sizes[q]) & (100 * sizes[q] >= 75 * sizes))
        want |= {(q, int(p)) for p in near}
    tree, got = jaccard_rtree.CountTree(points, sizes, 75, leaf=8), set()
    for q, p, score in tree.survivors(points, sizes, block=8):
        got |= {(int(q[x]), int(p[y])) for x, y in zip(*np.nonzero(score >= 0), strict=True)}
    assert got == want
    forest = jaccard_rtree.spanning_pairs(points, sizes, 75)
    assert set(forest) <= want and len(forest) >= 90


def test_components(spark):
    rng = random.Random(8)
    edges = [(i, i + 1) for i in range(50)] + [(rng.randrange(100, 140), rng.randrange(100, 140)) for _ in range(25)] + [(200, 300 + i) for i in range(40)]
    parent = {x: x for e in edges for x in e}

    def find(x):
        return x if parent[x] == x else find(parent[x])

    for a, b in edges:
        parent[max(find(a), find(b))] = min(find(a), find(b))
    got = {r["node"]: r["root"] for r in graph.components(spark.createDataFrame(edges, "a long, b long")).collect()}
    assert got == {x: find(x) for e in edges if e[0] != e[1] for x in e}


def test_packing(spark, docs, empty):
    rng = np.random.default_rng(2)
    lengths = np.unique(rng.integers(1, 60, 14))
    counts = rng.integers(1, 9, len(lengths))
    for buckets in (1, 2, 3, 4):
        pad = lambda ends: sum(int(c) * (min(e for e in ends if e >= x) - int(x)) for x, c in zip(lengths, counts, strict=True))
        best = min(pad([*cut, int(lengths[-1])]) for cut in itertools.combinations([int(x) for x in lengths[:-1]], buckets - 1))
        assert pad(packing.best_boundaries(lengths, counts, buckets)) == best
    rows = packing.pack(docs, buckets=4, budget=200).collect()
    assert len(rows) == docs.count()
    batches = {}
    for r in rows:
        batches.setdefault(r["batch"], []).append(r)
    assert sorted(batches) == list(range(len(batches)))
    for own in batches.values():
        assert len({r["boundary"] for r in own}) == 1 and sorted(r["slot"] for r in own) == list(range(len(own)))
        assert len(own) == 1 or len(own) * own[0]["boundary"] <= 200
        assert all(0 < r["length"] <= r["boundary"] and r["padding"] == r["boundary"] - r["length"] for r in own)
    assert packing.pack(empty).count() == 0


def test_packing_of_one_very_long_text(spark):
    """As many buckets as different lengths leave no padding, however long the longest text is."""
    lengths = [1, 3, 5, 7, 70_001]
    rows = packing.pack(documents(spark, [(i, "a " * n) for i, n in enumerate(lengths)]), buckets=5).collect()
    assert sorted(r["boundary"] for r in rows) == lengths and not any(r["padding"] for r in rows)


def test_urls(spark):
    urls = ["http://x.example.com/en/1", "http://www.example.com/en/a?q", "http://example.com/fr/", "HTTP://A.Net/es/x", "http://net/fr/", "http://a.net", "http://casino.org/", "http://casinos.org/", "http://cheap-free.org", "http://cheap.cheap.org", None, "no scheme casino", "http://", "http://é.org/pills#x"]
    df = spark.createDataFrame(list(enumerate(urls)) + [(None, "http://b.com/")], "page_id long, url string")
    got = {r["page_id"]: (r["host"], r["path"], r["rule"], r["verdict"]) for r in url_filter.judge_urls(df).collect()}
    assert got[0] == ("x.example.com", "/en/1", "example.com/en/", "block") and got[1][2:] == ("www.example.com/en/", "allow")
    assert got[2][2:] == ("com/", "allow") and got[3] == ("a.net", "/es/x", "net/es/", "block") and got[4][2:] == ("net/fr/", "block")
    assert got[5] == ("a.net", "", None, "allow") and got[6][3] == "block" and got[7][3] == "allow"
    assert got[8][3] == "block" and got[9][3] == "allow" and got[10] == ("", "", None, "allow") and got[11] == ("", "", None, "block")
    assert got[13][3] == "block" and got[None][2] == "com/"
    assert url_filter.judge_urls(df.limit(0)).count() == 0
    terms = spark.createDataFrame([("Pills", 2.0), ("pills", 1.0), ("buy", 0.5), ("now", 0.5), (None, 1.0), ("", 9.0)], "term string, weight double")
    weights = url_filter.read_vocabulary(terms)
    assert weights == {"pills": 2.0, "buy": 0.5, "now": 0.5}
    odd = [(1, "http://a.org/buy/now"), (1, "http://a.org/buy/now"), (2, "http://a.org/buy/buy"), (3, "http://a.org/" + "x" * 300_000 + "/pills"), (4, "http://a.org/pillsx")]
    named = spark.createDataFrame([(*r, "v", "h") for r in odd], "page_id long, url string, verdict string, host string")
    got = Counter((r["page_id"], r["verdict"]) for r in url_filter.judge_urls(named, weights=weights, needed=1.0).collect())
    assert got == {(1, "block"): 2, (2, "allow"): 1, (3, "block"): 1, (4, "allow"): 1}


def test_language_id(spark, empty):
    rng = random.Random(9)
    sound = {"en": ["the", "and", "shing", "with", "thing"], "fr": ["le", "é", "que", "aux", "oi"], "de": ["der", "und", "sch", "ung", "ä"]}
    rows, langs = [], {}
    for i in range(120):
        langs[i] = rng.choice(list(sound))
        rows.append((i, " ".join("".join(rng.choices(sound[langs[i]], k=2)) for _ in range(20))))
    rows += [(200, None), (201, "123 ... 456"), (202, ""), (203, "und" * 3000), (None, "the thing"), (5, rows[5][1])]
    got = lang_gru.identify(documents(spark, rows, langs)).collect()
    assert len(got) == len(rows)
    right = [r["lang_pred"] == langs[r["doc_id"]] for r in got if r["held_out"] and r["doc_id"] in langs]
    assert sum(right) >= 0.95 * len(right)
    assert {r["doc_id"]: r["lang_pred"] for r in got if r["doc_id"] in (200, 201, 202)} == dict.fromkeys((200, 201, 202), "und")
    assert all(0 <= r["score"] <= 1 for r in got)
    assert lang_gru.identify(empty).count() == 0
    kept = lang_gru.keep_identified(documents(spark, rows, langs))
    assert {r["doc_id"] for r in kept.collect()} == {i for i, _ in rows} - {200, 201, 202} and kept.columns == documents(spark, []).columns


def test_pooling_equals_a_plain_reading():
    """Windows with margins against one position at a time; a text within a window against the whole network."""
    net = lang_gru.ByteGru(4, 3, seed=2)
    texts = [b"", b"a", b"one two three", bytes(range(1, 200)) * 3, b"x" * 64]
    got = lang_gru.pooled(net, texts, window=64, margin=16, rows=3)
    for text, mean in zip(texts, got, strict=True):
        want = np.zeros(3)
        for s in range(0, len(text), 64):
            begin = max(0, s - 16)
            row = np.frombuffer(text[begin : s + 80], np.uint8)
            states = {}
            for d, order in (("f", row), ("b", row[::-1])):
                h, states[d] = np.zeros(4), []
                for byte in order:
                    x = net.p["x" + d][byte].astype(float)
                    z, r = np.clip(0.25 * (x[:8] + h @ net.p["g" + d]) + 0.5, 0, 1).reshape(2, 4)
                    h = z * h + (1 - z) * np.clip(x[8:] + (r * h) @ net.p["c" + d], -1, 1)
                    states[d].append(h)
            for i in range(s - begin, s - begin + len(text[s : s + 64])):
                e = np.exp(np.concatenate((states["f"][i], states["b"][::-1][i])) @ net.p["out"] + net.p["bias"])
                want += e / e.sum()
        assert np.allclose(mean, want / max(1, len(text)), atol=1e-4)


def test_gradients_are_exact():
    net = lang_gru.ByteGru(3, 2)
    net.p = {k: v.astype(np.float64) for k, v in net.p.items()}
    data, label, weight = np.array([[65, 66, 67], [66, 66, 70]], np.uint8), np.array([0, 1]), np.array([1.0, 2.0])
    _, grad = net.gradients(data, label, weight)
    for name in net.p:
        spot = np.unravel_index(np.abs(grad[name]).argmax(), grad[name].shape)
        old = net.p[name][spot]
        losses = []
        for step in (1e-3, -1e-3):
            net.p[name][spot] = old + step
            losses.append(net.gradients(data, label, weight)[0])
        net.p[name][spot] = old
        assert grad[name][spot] == pytest.approx((losses[0] - losses[1]) / 2e-3, rel=0.05, abs=1e-4)


def test_top_k(spark):
    rng = np.random.default_rng(3)
    rows = [(i, [float(x) for x in rng.normal(size=8)], 0) for i in range(300)]
    rows += [(300, None, 0), (301, [1.0, None] * 4, 0), (302, [float("nan")] * 8, 0), (303, [float("inf")] * 8, 0), (400, rows[0][1], 0), (401, rows[0][1], 0), (None, rows[0][1], 0), (500, [1.0, 2.0], 0)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>, label int")
    vec = {i: np.floor(1024 * np.array(v, np.float32).astype(float)).astype(int) for i, v, _ in rows if i is not None and v is not None and None not in v and np.isfinite(v).all()}
    for per_group in (1024, 3):
        got = topk_blocks.top_k(df, lambda i: i % 100 == 0, k=5, rows_per_block=16, blocks_per_group=per_group).collect()
        want = set()
        for q in (i for i in vec if i % 100 == 0):
            near = sorted((-int(vec[q] @ v), i) for i, v in vec.items() if i != q and len(v) == len(vec[q]))[:5]
            want |= {(q, r + 1, i, -s) for r, (s, i) in enumerate(near)}
        assert {tuple(r) for r in got} == want and len(got) == len(want)
    assert topk_blocks.top_k(df.limit(0), lambda i: i % 100 == 0).count() == 0


def test_top_k_of_equal_scores_and_clashing_names(spark):
    """Ties go to the smaller id; columns may have the names that the operator uses inside."""
    rows = [(i, [1.0, 0.5], i, "x", 7) for i in range(40)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>, rank int, g string, block int")
    got = {tuple(r) for r in topk_blocks.top_k(df, lambda i: i % 20 == 0, k=3, rows_per_block=4, blocks_per_group=2).collect()}
    score = 1024 * 1024 + 512 * 512
    assert got == {(0, 1, 1, score), (0, 2, 2, score), (0, 3, 3, score), (20, 1, 0, score), (20, 2, 1, score), (20, 3, 2, score)}
    met = topk_blocks.top_k(df, lambda i: i % 20 == 0, k=3, rows_per_block=4, blocks_per_group=2, counts=True).first()
    assert met["queries"] and met["scored"] <= met["met"]


def test_blocks_are_pruned():
    rng = np.random.default_rng(4)
    blocks = []
    for b in range(20):
        m = rng.integers(-10, 10, (32, 8)) + 100 * np.eye(8, dtype=int)[b % 8] * (1 if b < 8 else -1)
        blocks.append((np.arange(b * 32, b * 32 + 32), m, m.min(axis=0), m.max(axis=0)))
    _, scored = topk_blocks.search_blocks([(-1, 100 * np.eye(8, dtype=int)[3], None)], blocks, 5)
    assert scored < 5


def lower_ascii(x):
    return "".join(c.lower() if "A" <= c <= "Z" else c for c in x)


def deduplicated_by_force(rows, items):
    """What the three middle stages leave of (id, text) rows: id -> text."""
    key = lambda x: lower_ascii(x.strip(" \t\n\x0b\x0c\r"))
    holders = {}
    for i, t in rows:
        for x in t.split("\n"):
            if len(key(x)) >= 20:
                holders.setdefault(key(x), set()).add(i)
    cut = []
    for i, t in rows:
        lines = t.split("\n")
        left = [x for x in lines if len(holders.get(key(x), ())) < 3 or i == max(holders[key(x)])]
        if len(left) == len(lines) or "\n".join(left).split():
            cut.append((i, "\n".join(left)))
    named = {i: name for (i, _, name), _ in components_by_force(cut).items()}
    split = lambda t: re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", lower_ascii(t))
    windows = {tuple(w[s : s + 13]) for t in items if (w := split(t)) for s in range(max(1, len(w) - 12))}
    out = {}
    for i, t in cut:
        w, hit = split(t), set()
        for win in windows:
            for s in range(len(w) - len(win) + 1):
                if tuple(w[s : s + len(win)]) == win:
                    hit |= set(range(s, s + len(win)))
        if named[i] == i and not (hit and 20 * len(hit) >= len(w)):
            out[i] = t
    return out


def test_pipeline_stages(spark, texts, tmp_path):
    import corpus_pipeline

    rows = [(i, t) for i, t in texts]
    df = documents(spark, rows, {}).select("doc_id", "text", "lang", "source", "n_chars")
    spark.createDataFrame([(1, texts[5][1])], "item_id long, text string").write.parquet(str(tmp_path / "benchmark.parquet"))
    left, found = df, []
    for n, (name, stage) in enumerate(corpus_pipeline.STAGES):
        path = str(tmp_path / name)
        stage(spark, left, str(tmp_path)).write.parquet(path)
        after = spark.read.parquet(path)
        if n < len(corpus_pipeline.STAGES) - 1:
            assert after.columns == df.columns
        assert {r["doc_id"] for r in after.collect()} <= {r["doc_id"] for r in left.collect()}
        left = after
        found.append(after)
    ids = {r["doc_id"] for r in left.collect()}
    start, end = ({r["doc_id"]: r["text"] for r in found[n].collect()} for n in (0, 3))
    assert end == deduplicated_by_force(sorted(start.items()), [texts[5][1]]) and set(end) == ids
    assert 5 not in ids and len({0, 25, 26, 27} & ids) == 1 and {2, 3, 4, 6} <= ids
    assert set(queries.oracles()) <= set(queries.QUERIES)
