"""Training-data operators on a small table with every awkward row, against brute force."""

from __future__ import annotations

import hashlib
import math
import random
import re
import zlib
from collections import Counter, defaultdict

import numpy as np
import pytest

from namefold.llm import langid, linealign, lmscore, mixing, neardup, repeats, warc, wordpiece
from namefold.llm.components import connected
from namefold.llm.ctw import gram_codes, gram_parts
from namefold.llm.decontaminate import decontaminate, find_leaks
from namefold.llm.ivfpq import search
from namefold.llm.shared import fresh_folder
from namefold.llm.textbytes import LOWER

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, row long, key string, score double"
ROWS: list[tuple] = []


def _rows():
    if ROWS:
        return ROWS
    rng = random.Random(5)
    words = {l: ["".join(rng.choices(a, k=rng.randint(2, 7))) for _ in range(80)] for l, a in (("en", "theoandrsi"), ("de", "eniurschgzü"))}
    doc = lambda l, n: " ".join(rng.choices(words[l], k=n))
    base = [doc("en", 90) for _ in range(6)] + [doc("de", 80) for _ in range(6)]
    passage, line = doc("en", 60), "this line of ten words is in very many documents here"
    texts = [*base]
    texts += [base[0], base[0].upper(), base[1].replace(" ", "  ", 9), base[2] + " tail", "head " + base[3], base[4][:-30]]
    texts += [f"{doc('en', 20)}\n{passage}\n{doc('en', 5)}" for _ in range(3)]
    texts += [f"{line}\n{doc('de', 12)}\n{line}" for _ in range(12)]
    texts += ["", None, " \t\n", "one", "two words", "12 34 !!", "x" * 3000, doc("en", 4000), "aaaa " * 60, base[5]]
    rows = [(i, t, None if i % 7 == 3 else ("de" if t and "ü" in t else "en"), [None, "a", "b", "c"][i % 4], len(t or ""), 1, "k", 0.5) for i, t in enumerate(texts)]
    rows.append(rows[0])  # a row twice
    rows.append((None, base[0], "en", "a", 1, 1, "k", 0.5))
    ROWS.extend(rows)
    return rows


@pytest.fixture(scope="module")
def docs(spark):
    return spark.createDataFrame(_rows(), SCHEMA).repartition(3)


@pytest.fixture(scope="module")
def empty(spark):
    return spark.createDataFrame([], SCHEMA)


def words_of(text):
    return re.findall(rb"[^\x20\x09-\x0D]+", (text or "").encode().translate(bytes(range(65)) + bytes(range(97, 123)) + bytes(range(91, 256))))


@pytest.mark.parametrize(("k", "percent", "block"), [(3, 85, 512), (5, 80, 2)])
def test_near_duplicates(docs, k, percent, block):
    sets = defaultdict(set)
    for i, t, *_ in _rows():
        w = words_of(t)
        if i is not None:
            sets[i] |= {tuple(w[j : j + k]) for j in range(len(w) - k + 1)} if len(w) >= k else ({tuple(w)} if w else set())
    low = {i: i for i in sets}
    for _ in sets:
        for a in sets:
            for b in sets:
                n = len(sets[a] & sets[b])
                if n and 100 * n >= percent * (len(sets[a]) + len(sets[b]) - n):
                    low[b] = min(low[a], low[b])
    got = neardup.near_duplicates(docs, k=k, percent=percent, block=block).collect()
    assert len(got) == len(_rows())
    for r in got:
        if r["doc_id"] is None:
            assert r["component_id"] is None and r["kept"]
        else:
            assert (r["n_shingles"], r["component_id"], r["kept"]) == (len(sets[r["doc_id"]]), low[r["doc_id"]], low[r["doc_id"]] == r["doc_id"])


def test_near_duplicates_chain_beyond_the_first_comparison(spark):
    """Neighbours in a chain are alike, its ends are not: one component only if later comparisons are made."""
    base = [f"w{i}" for i in range(200)]
    chain = [" ".join(base[i * 6 : i * 6 + 100]) for i in range(12)]
    d = spark.createDataFrame([(i, t) for i, t in enumerate(chain)], "doc_id long, text string")
    got = {r["doc_id"]: r["component_id"] for r in neardup.near_duplicates(d, k=3, percent=85, block=3).collect()}
    assert set(got.values()) == {0}


def test_near_duplicates_fetches_sets_only_where_links_are_open(spark, monkeypatch):
    """Texts alike in part meet in buckets of two, which one comparison settles; sizes too far apart need none."""
    base = [f"w{i}" for i in range(5000)]
    alike = [" ".join(base[i * 200 + j * 10 : i * 200 + j * 10 + 100]) for i in range(12) for j in range(2)]
    part = [" ".join(base[3000 + i * 150 : 3000 + i * 150 + n]) for i in range(12) for n in (100, 75)]
    d = spark.createDataFrame(list(enumerate(alike + part)), "doc_id long, text string")
    fetch, asked = neardup._sets_of, []
    monkeypatch.setattr(neardup, "_sets_of", lambda docs, ids, k: (asked.append(sorted(r["doc_id"] for r in ids.collect())), fetch(docs, ids, k))[1])
    got = neardup.near_duplicates(d, k=3, percent=85).collect()
    assert all(r["kept"] for r in got)
    assert asked[0] and max(asked[0]) < len(alike)
    assert asked[1] == []


def test_components(spark):
    rng = random.Random(4)
    links = [(rng.randrange(200), rng.randrange(200)) for _ in range(130)] + [(i, i + 1) for i in range(300, 340)]
    low = {}
    for x in {v for l in links for v in l}:
        low[x] = x
    for _ in range(60):
        for a, b in links:
            low[a] = low[b] = min(low[a], low[b])
    got = {r["node"]: r["component"] for r in connected(spark.createDataFrame(links, "u long, v long").repartition(5)).collect()}
    assert got == {x: low[x] for x in {v for l in links for v in l if l[0] != l[1]}}


def test_few_links_take_few_jobs_and_many_give_the_same(spark):
    """What parts leave of a short link table is contracted at once; the rounds for long ones end alike."""
    rng = random.Random(5)
    links = [(rng.randrange(300), rng.randrange(300)) for _ in range(200)] + [(i + 1, i) for i in range(400, 460)]
    table = spark.createDataFrame(links, "u long, v long").repartition(5)
    spark.sparkContext.setJobGroup("few-links", "connected")
    at_once = {(r["node"], r["component"]) for r in connected(table).collect()}
    spark.sparkContext.setLocalProperty("spark.jobGroup.id", None)
    jobs = len(spark.sparkContext.statusTracker().getJobIdsForGroup("few-links"))
    assert at_once == {(r["node"], r["component"]) for r in connected(table, few=0).collect()}
    assert {(i, 400) for i in range(400, 461)} <= at_once
    assert jobs <= 12
    assert connected(table.limit(0)).count() == connected(table.limit(0), few=-1).count() == 0


def test_near_duplicates_of_an_id_with_sets_of_unlike_sizes(spark):
    """A bucket's smallest id can stand for several sets; each finds its near copies, and the id joins them."""
    words = [f"w{i}" for i in range(120)]
    long, short = " ".join(words), " ".join(words[:80])
    d = spark.createDataFrame([(1, long), (1, short), (2, long + " x"), (3, short + " y"), (4, "something else entirely here")], "doc_id long, text string")
    got = {r["doc_id"]: r["component_id"] for r in neardup.near_duplicates(d, k=3, percent=85).collect()}
    assert got == {1: 1, 2: 1, 3: 1, 4: 4}


def test_token_counts(docs, empty):
    first, _ = wordpiece.load_vocabulary(wordpiece.DEFAULT_VOCABULARY)
    vocabulary = set(first)

    def pieces(w):
        w, i, n = (*w, wordpiece.WORD_END), 0, 0
        while i < len(w):
            j = next(j for j in range(len(w), i, -1) if w[i:j] in vocabulary)
            n, i = n + (w[i:j] != (wordpiece.WORD_END,)), j
        return n

    cost = {}
    for r, (_, text, *_rest) in zip(sorted(wordpiece.token_counts(docs).collect(), key=lambda r: (r["doc_id"] is None, r["doc_id"])), sorted(_rows(), key=lambda r: (r[0] is None, r[0])), strict=True):
        w = (text or "").lower().encode().split()
        assert (r["n_words"], r["n_tokens"], r["n_unknown"]) == (len(w), sum(cost.setdefault(x, None) or cost.__setitem__(x, pieces(x)) or cost[x] for x in w), 0)
    assert wordpiece.token_counts(empty).count() == 0


def test_languages(docs, empty):
    got = langid.identify_languages(docs).collect()
    assert len(got) == len(_rows())
    text = {i: t for i, t, *_ in _rows()}
    for r in got:
        if r["doc_id"] is None:
            assert r["held_out"]
            continue
        t = text[r["doc_id"]]
        assert r["held_out"] == (zlib.crc32(str(r["doc_id"]).encode()) % 5 == 0)
        assert 0 <= r["score"] <= 1
        if not re.search(r"[^\W\d_]", t or ""):
            assert (r["lang_pred"], r["score"]) == ("und", 0.0)
        elif len(t) > 60 and "x" not in t and "aaa" not in t:
            assert r["lang_pred"] == ("de" if "ü" in t else "en")
    assert langid.identify_languages(empty).count() == 0


def test_language_accuracy(spark):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    got = langid.identify_languages(docs).join(docs.select("doc_id", "lang"), "doc_id").where("held_out")
    assert got.where("lang = lang_pred").count() >= 0.98 * got.count()


def test_lm_scores(docs, empty):
    train = lambda i: i is not None and zlib.crc32(str(i).encode()) % 7 != 2
    count, ends = Counter(), 0
    for i, t, *_ in _rows():
        if train(i):
            count.update(words_of(t))
            ends += 1
    n, v = sum(count.values()) + ends, len(count) + 1
    got = lmscore.score_texts(docs, chunk_bytes=4000).collect()
    assert len(got) == len(_rows())
    text = {i: t for i, t, *_ in _rows()}
    bits = []
    for r in got:
        w = words_of(text[r["doc_id"]])
        base = sum(math.log10((count[x] + 1) / (n + v + 1)) for x in w) + math.log10((ends + 1) / (n + v + 1))
        assert (r["n_tokens"], r["n_known"], r["train_tokens"], r["held_out"]) == (len(w) + 1, sum(x in count for x in w) + 1, n, not train(r["doc_id"]))
        assert abs(r["base_score"] - base) < 1e-6 * abs(base)
        assert r["score"] < 0
        bits.append(-r["score"] / math.log10(2) / (len((text[r["doc_id"]] or "").encode()) + 1))
    assert np.median(bits) < 5
    assert lmscore.score_texts(empty).count() == 0
    none = lmscore.score_texts(docs.where("doc_id is null")).collect()
    assert [(r["n_known"], r["train_tokens"]) for r in none] == [(0, 0)] and none[0]["score"] < 0


def test_mixing(docs, empty):
    got = mixing.mix_sources(docs, block=4, shard_docs=5).collect()
    again = mixing.mix_sources(docs.repartition(7), block=4, shard_docs=5).collect()
    key = lambda r: (r["doc_id"] is None, r["doc_id"], r["taken"])
    assert sorted(map(tuple, got), key=str) == sorted(map(tuple, again), key=str)
    size, taken, target = Counter(), Counter(), {}
    for r in got:
        assert r["size"] >= 0 and 0 <= r["taken"] <= 2 * r["size"]
        size[r["source"]] += r["size"]
        taken[r["source"]] += r["taken"]
        target[r["source"]] = r["target"]
    names = sorted((s for s in size if s is not None)) + [None]
    weight, total, left, goal = {s: (3, 1, 2)[i % 3] for i, s in enumerate(names)}, 1.5 * sum(size.values()), set(names), {}
    while left:
        rest = total - sum(goal.values())
        over = [s for s in left if rest * weight[s] / sum(weight[x] for x in left) > 2 * size[s]]
        if not over:
            goal |= {s: rest * weight[s] / sum(weight[x] for x in left) for s in left}
            break
        goal |= {s: 2 * size[s] for s in over}
        left -= set(over)
    for s in names:
        assert abs(target[s] - goal[s]) < 1e-6 and abs(taken[s] - goal[s]) <= 40
    assert mixing.mix_sources(empty).count() == 0
    assert key


def test_sainte_lague(spark):
    rng = random.Random(8)
    for seats in (0, 7, 100, 12345):
        votes = [rng.choice([0, 1, 5, 17, 100, 1000, 33333]) for _ in range(20)]
        won = [0] * 20
        for _ in range(seats if seats < 1000 else 0):
            k = max(range(20), key=lambda i: (votes[i] / (2 * won[i] + 1), -i))
            won[k] += 1
        df = spark.createDataFrame([(1, i, float(v), seats) for i, v in enumerate(votes)], "g int, i int, w double, seats long")
        got = [r["out"] for r in mixing.sainte_lague(df, ["g"], ["i"], "w", "seats", "out").orderBy("i").collect()]
        assert sum(got) == (seats if any(votes) else 0)
        if seats < 1000:
            assert got == won


def test_repeated_bytes(docs, empty):
    seen, expected = {}, {}
    rows = [(i, (t or "").encode()) for i, t, *_ in _rows()]
    for i, b in rows:
        for j in range(len(b) - 49):
            if i is not None:
                seen[b[j : j + 50]] = min(i, seen.get(b[j : j + 50], 1 << 60))
    for i, b in rows:
        cover = np.zeros(len(b), bool)
        for j in range(len(b) - 49):
            if i is not None and seen[b[j : j + 50]] < i:
                cover[j : j + 50] = True
        edge = np.diff(np.concatenate([[0], cover.astype(int), [0]]))
        expected[i] = (len(b), int(cover.sum()), int((edge == 1).sum()), hashlib.sha256(bytes(np.frombuffer(b, np.uint8)[~cover])).hexdigest())
    got = repeats.repeated_bytes(docs).collect()
    assert len(got) == len(rows)
    for r in got:
        assert (r["n_bytes"], r["n_removed"], r["n_spans"], r["kept_sha256"]) == expected[r["doc_id"]], r["doc_id"]
    assert sum(r["n_removed"] for r in got) > 1000
    assert repeats.repeated_bytes(empty).count() == 0


def test_leaks(spark, docs, empty):
    text = {i: t for i, t, *_ in _rows()}
    items = [(0, text[18].split("\n")[1]), (1, text[6][20:140].upper()), (2, text[7][10:100].replace("e", "E", 3)[:-2] + "zz"), (3, "never seen in any of the documents of this table"), (4, None), (5, ""), (6, "tiny")]
    bench = spark.createDataFrame(items, "item_id long, text string")
    got = {(r["doc_id"], r["item_id"]): r["distance"] for r in find_leaks(docs, bench).collect()}
    assert {(18, 0), (19, 0), (20, 0)} <= set(got) and got[18, 0] == 0
    assert (6, 1) in got and 0 < got[7, 2] <= 5
    assert not {i for _, i in got} & {3, 4, 5, 6}
    assert find_leaks(docs, bench, block_bytes=100).count() == find_leaks(docs, bench).count()
    kept = decontaminate(docs, bench)
    assert kept.columns == docs.columns and kept.where("doc_id in (6, 7, 18, 19, 20)").count() == 0
    assert kept.where("doc_id = 21").count() == 1
    assert find_leaks(empty, bench).count() == 0 and find_leaks(docs, bench.limit(0)).count() == 0


def test_rare_languages_keep_their_words(spark):
    """A language with one document in 150 keeps what is sampled and what the tables hold of it, words seen once as well."""
    rng = random.Random(2)
    common, rare = (["".join(rng.choices(a, k=7)) for _ in range(600)] for a in ("abcdefgh", "mnopqrst"))
    rows = [(i, " ".join(rng.choices(common, k=60)), "en") for i in range(600)]
    rows += [(1000 + i, " ".join(rare[20 * i : 20 * i + 20]), "xx") for i in range(4)]
    df = spark.createDataFrame(rows, "doc_id long, text string, lang string").repartition(3)
    model = langid.fit(df, sample_docs=100, max_items=150)
    assert model.langs == ["en", "xx"]
    held = lambda words: len({langid.item_hash(w) for w in words} & set(model.tables[0].tolist()))
    assert held(rare[:80]) == 80
    assert 60 < held(common) <= 240
    assert len(langid.fit(df, sample_docs=10_000).tables[0]) == len(set(common)) + 80
    assert langid.shares({"a": 3, "b": 100, "c": 50}, 63) == {"a": 3, "b": 30, "c": 30}


def _plain_tree(texts, depth):
    """Context-tree weighting as it is defined, node by node: a function that gives the log10 probability of a text."""
    counts = defaultdict(lambda: [0, 0])
    decisions = lambda t: [(bytes([0xFE] * depth + list(t))[i : i + depth], b) for i, b in enumerate([*t, 0xFF])]
    bits = lambda b: [((1 << j) | (b >> (8 - j)), (b >> (7 - j)) & 1) for j in range(8)]
    for t in texts:
        for context, b in decisions(t):
            for prefix, bit in bits(b):
                for d in range(depth + 1):
                    counts[context[depth - d :], prefix][bit] += 1
    below = defaultdict(list)
    for c, prefix in counts:
        if c:
            below[c[1:], prefix].append(c)
    kt = lambda n: math.lgamma(n[0] + 0.5) + math.lgamma(n[1] + 0.5) - 2 * math.lgamma(0.5) - math.lgamma(sum(n) + 1)
    total, weight = {}, {}
    for c, prefix in sorted(counts, key=lambda x: -len(x[0])):
        own = kt(counts[c, prefix])
        if len(c) == depth:
            total[c, prefix] = own
            continue
        rest = sum(total[x, prefix] for x in below[c, prefix])
        top = max(own, rest)
        total[c, prefix] = top + math.log((math.exp(own - top) + math.exp(rest - top)) / 2)
        weight[c, prefix] = math.exp(own - math.log(2) - total[c, prefix])

    def score(t):
        out = 0.0
        for context, b in decisions(t):
            for prefix, bit in bits(b):
                path = [context[depth - d :] for d in range(depth + 1)]
                path = [c for c in path if (c, prefix) in counts]
                p = [(counts[c, prefix][1] + 0.5) / (sum(counts[c, prefix]) + 1) for c in path] or [0.5]
                q = p[-1]
                for c, own in zip(path[::-1], p[::-1], strict=False):
                    if len(c) < depth:
                        q = weight[c, prefix] * own + (1 - weight[c, prefix]) * q
                out += math.log10(q if bit else 1 - q)
        return out

    return score


def test_scores_equal_a_plain_context_tree(spark):
    rng = random.Random(4)
    rows = [(i, " ".join(rng.choices(["the", "cat", "sat", "mat", "ähm", "zzz"], k=rng.randint(0, 12)))) for i in range(60)] + [(60, None), (61, "The END")]
    df = spark.createDataFrame(rows, "doc_id long, text string").repartition(3)
    low = lambda t: bytes(b + 32 if 65 <= b <= 90 else b for b in (t or "").encode())
    score = _plain_tree([low(t) for i, t in rows if zlib.crc32(str(i).encode()) % 7 != 2], 4)
    text = dict(rows)
    for r in lmscore.score_texts(df, depth=4, chunk_bytes=300).collect():
        assert abs(r["score"] - score(low(text[r["doc_id"]]))) < 1e-4 * (1 + abs(r["score"]))


def test_long_texts_go_in_parts():
    text = ("abc déf " * 3000).encode()
    data, at = np.frombuffer(b"x" + text + b"yz", np.uint8), np.array([0, 1, 1 + len(text), 3 + len(text)])
    whole, start = gram_codes(LOWER[data], at, 5)
    got = list(gram_parts(data, at, 5, 1000))
    assert len(got) > 10 and np.array_equal(np.concatenate([g[2] for g in got]), whole)
    got = list(gram_parts(data[1 : 1 + 5000], np.array([0, 5000]), 5, 1000))
    assert np.array_equal(np.concatenate([g[2] for g in got]), gram_codes(data[1:5001], np.array([0, 5000]), 5)[0])


def test_decontamination_keeps_clean_rows_beside_leaking_ones(spark):
    item = "a benchmark passage that some of the rows below hold as it is"
    rows = [(None, f"head {item} tail"), (None, "clean without id"), (None, None), (5, item), (5, "clean namesake"), (6, "clean")]
    docs = spark.createDataFrame(rows, "doc_id long, text string").repartition(2)
    kept = decontaminate(docs, spark.createDataFrame([(1, item)], "item_id long, text string"))
    assert {tuple(r) for r in kept.collect()} == {rows[1], rows[2], rows[4], rows[5]}


def test_line_dedup(docs, empty):
    got = {r["doc_id"]: r for r in linealign.dedup_lines(docs).collect() if r["doc_id"] is not None}
    text = {i: t for i, t, *_ in _rows()}
    passage, line = text[18].split("\n")[1], "this line of ten words is in very many documents here"
    assert passage in got[18]["text"] and passage not in got[19]["text"] and passage not in got[20]["text"]
    assert got[21]["text"].count(line) == 2 and got[22]["text"].count(line) == 0
    assert got[12]["text"] == "" and got[0]["text"] == text[0]  # a later copy loses its only line
    assert got[33]["text"] == "" and got[34]["text"] is None
    for i in (1, 13, 36, 40):
        assert got[i]["text"] == text[i]
    assert linealign.dedup_lines(docs).count() == len(_rows())
    assert set(docs.columns) < set(linealign.dedup_lines(docs).columns)
    assert linealign.dedup_lines(empty).count() == 0


def test_line_dedup_takes_every_block_of_any_earlier_document(spark):
    """Against all runs of all pairs; copies of documents whose lines have several first holders go as a whole."""
    rng = random.Random(9)
    pool = [" ".join(f"w{rng.randrange(99)}" for _ in range(rng.choice((1, 2, 3, 4, 6, 11)))) for _ in range(40)]
    made = [[rng.choice(pool) for _ in range(rng.randint(1, 9))] for _ in range(40)]
    made += [list(made[i]) for i in range(40)]  # exact copies
    made += [made[i][2:] + made[i + 1][:4] + [f"new {i}"] for i in range(0, 30, 3)]
    made += [["short one"], ["short one"]]
    held = [[(p, linealign.line_key(x), len(x.split())) for p, x in enumerate(m)] for m in made]
    expected = []
    for i, later in enumerate(made):
        gone = set()
        for earlier in made[:i]:
            for a in range(len(later)):
                for b in range(len(earlier)):
                    n = 0
                    while a + n < len(later) and b + n < len(earlier) and later[a + n] == earlier[b + n]:
                        n += 1
                    if sum(len(x.split()) for x in later[a : a + n]) >= 10 or later == earlier:
                        gone |= set(range(a, a + n))
        expected.append([x for p, x in enumerate(later) if p not in gone])
        aligned = {p for j in range(i) for p in linealign.common_blocks(held[i], [x[:2] for x in held[j]], 10)}
        assert aligned <= gone
    df = spark.createDataFrame([(i, "\n".join(m)) for i, m in enumerate(made)], "doc_id long, text string").repartition(3)
    got = {r["doc_id"]: r["text"] for r in linealign.dedup_lines(df).collect()}
    assert [got[i] for i in range(len(made))] == ["\n".join(x) for x in expected]
    assert all(got[i] == "" for i in [*range(40, 80), 91])


def test_neighbours(spark):
    rng = np.random.default_rng(3)
    v = rng.normal(size=(400, 16))
    v[50:90] = v[49]  # many equal vectors
    rows = [(i, [float(np.float32(x)) for x in v[i]]) for i in range(400)]
    rows += [(400, None), (401, [0.0] * 16), (402, [float("nan")] + [1.0] * 15), (403, [None] + [1.0] * 15), (404, [1.0] * 3), (None, [1.0] * 16), (405, [])]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>").repartition(3)
    got = search(df, df.where("vec_id % 20 = 0"), lists=8)
    by = defaultdict(list)
    for r in got.orderBy("query_id", "rank").collect():
        by[r["query_id"]].append((r["vec_id"], r["score"]))
    x = np.array([np.float32(r) for r in v], np.float64)
    hit = 0
    for q in range(0, 400, 20):
        d = np.sqrt(((x - x[q]) ** 2).sum(1))
        best = [i for i in np.lexsort((np.arange(400), d)) if i != q][:10]
        hit += len({i for i, _ in by[q]} & set(best))
        assert len(by[q]) == 10 and all(abs(d[i] - s) < 1e-9 for i, s in by[q])
        assert [s for _, s in by[q]] == sorted(s for _, s in by[q])
    assert hit >= 0.9 * 200 and set(by) == set(range(0, 400, 20))
    assert search(df.limit(0), df.limit(0)).count() == 0
    small = df.where("vec_id < 5")
    assert search(small, small.where("vec_id = 0")).count() == 4


def test_archives(spark):
    big = "<p>" + "é" * 900
    rows = [(1, "http://a/", big), (2, "http://b/ c", big), (3, None, big), (4, "u", "short"), (5, "u", "short"), (6, "u", None), (7, "u", ""), (None, "n", "x" * 2000), (8, "h", "line\r\n\r\nbreaks" * 100), (3, None, big)]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string").repartition(3)
    folder = fresh_folder(spark, "warc-test")
    manifest = warc.write_archives(pages, folder, shard_bytes=3000, roll_bytes=400)
    assert manifest.agg({"n_records": "sum"}).first()[0] == len(rows) and manifest.count() > 1
    got = warc.read_archives(spark, folder).collect()
    assert sorted((r["page_id"] or -1, r["url"] or "") for r in got) == sorted((i or -1, (u or "").replace(" ", "%20")) for i, u, _ in rows)
    for r in got:
        html = next((h or "").encode() for i, _, h in rows if i == r["page_id"])
        assert (r["payload_bytes"], r["payload_digest"]) == (len(html), hashlib.sha1(html).hexdigest())
        if r["page_id"] in (1, 2):
            assert (r["record_type"], r["refers_to"], r["payload"]) == ("revisit", 3, None)
        else:
            assert (r["record_type"], r["refers_to"], bytes(r["payload"])) == ("response", None, html)
    second = fresh_folder(spark, "warc-test")
    again = warc.write_archives(pages.repartition(5), second, shard_bytes=3000, roll_bytes=400)
    assert sorted(r["sha256"] for r in again.collect()) == sorted(r["sha256"] for r in manifest.collect())
    third = fresh_folder(spark, "warc-test")
    assert warc.write_archives(pages.limit(0), third).count() == 0 and warc.read_archives(spark, third).count() == 0


def test_alignment_of_a_pair():
    a = [(i, 1, i) for i in range(6)]
    assert linealign.align(a, a) == ({0, 1, 2, 3, 4, 5}, 1)
    moved = [(0, 1, 3), (1, 1, 4), (2, 1, 5), (3, 1, 0), (4, 1, 1)]
    assert linealign.align(moved, a) == ({0, 1, 2, 3, 4}, 2)
    twice = [(0, 2, 7), (2, 2, 7), (9, 2, 7)]
    assert linealign.align(twice, [(5, 2, 7)]) == ({0, 1, 2, 3, 9, 10}, 3)
    back = [(i, 1, 40 - i) for i in range(40)]
    assert linealign.align(back, [(i, 1, i) for i in range(41)]) == (set(range(40)), 40)


def test_a_block_goes_whoever_had_its_lines_before(spark):
    """A block that document 3 has whole goes from 5, also where 1 and 2 had single lines of it."""
    x, y, z = ("alpha beta gamma delta one", "epsilon zeta eta theta two", "iota kappa lambda mu three")
    rows = [(1, f"{x}\nnothing else of that kind"), (2, f"other words\n{y}\nend"), (3, f"start\n{x}\n{y}\n{z}\nstop"), (5, f"own line\n{x}\n{y}\n{z}\nlast")]
    for given in (rows, rows[2:]):
        df = spark.createDataFrame(given, "doc_id long, text string")
        got = {r["doc_id"]: r["text"] for r in linealign.dedup_lines(df).collect()}
        assert got == dict(given) | {5: "own line\nlast"}


def test_shards_are_balanced_whatever_the_ids(spark):
    rows = [(i, f"u{i}", f"{i} " + "x" * 500) for i in range(1000)] + [(1 << 50, "far", "y" * 500), (-(1 << 62), "low", "z" * 500), (7, "twice", "w" * 500)]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string").repartition(4)
    folder = fresh_folder(spark, "warc-test")
    manifest = warc.write_archives(pages, folder, shard_bytes=50_000, roll_bytes=1 << 30).collect()
    assert len(manifest) in (10, 11) and sum(r["n_records"] for r in manifest) == len(rows)
    assert max(r["n_records"] for r in manifest) <= 101
    files = sorted(manifest, key=lambda r: r["file"])
    first = [r["page_id"] for r in warc.read_archives(spark, f"{folder}/{files[0]['file']}").collect()]
    assert first == sorted(first) and first[0] == -(1 << 62)
    few = fresh_folder(spark, "warc-test")
    assert len({r["file"].split("-")[1] for r in warc.write_archives(pages, few, shard_bytes=50_000, most_shards=3).collect()}) == 3
