"""Edge cases and brute-force versions of the ten operators: nulls, empty and long texts, ties, repeated rows, empty tables, extra columns."""

import collections
import hashlib
import math
import re

import numpy as np
import pytest

from graphsum.llm import chat, decontaminate, embeddings, language, license_scan, line_dedup, minhash, pieces, quality, urls
from graphsum.llm.components import connected_components
from graphsum.sources.scratch import Scratch

DOCS = "doc_id long, text string, lang string, source string, n_chars long, _k string, h string, component string, n string"


def docs(spark, rows):
    return spark.createDataFrame([(i, t, "en", "s", None if t is None else len(t), "x", "y", "z", "w") for i, t in rows], DOCS)


LONG = " ".join(f"word{i % 977}x{i}" for i in range(60_000))
EDGE = [(None, "a line of a lost row\nshared line of text"), (1, None), (2, ""), (3, "\n\n"), (4, "shared line of text\nshared line of text"), (5, "shared line of text"), (5, "shared line of text"), (6, LONG), (7, " \t Shared Line of TEXT \x0b"), (8, "é" * 12 + "\n short")]


def test_components(spark):
    e = spark.createDataFrame([(1, 2), (2, 3), (3, 1), (9, 8), (8, 7), (7, 5), (4, 4), (None, 3), (2, 1)], "a long, b long")
    got = {r["id"]: r["component"] for r in connected_components(e, Scratch(spark, "t")).collect()}
    assert got == {1: 1, 2: 1, 3: 1, 5: 5, 7: 5, 8: 5, 9: 5}
    assert connected_components(e.limit(0), Scratch(spark, "t")).count() == 0


def brute_lines(rows):
    strip, low = " \t\n\x0b\x0c\r", lambda s: "".join(c.lower() if "A" <= c <= "Z" else c for c in s)
    owner = {}
    for i, t in rows:
        for line in (t or "").split("\n"):
            k = low(line.strip(strip))
            if i is not None and len(k) >= 10:
                owner[k] = min(owner.get(k, i), i)
    out = []
    for i, t in rows:
        lines = (t or "").split("\n")
        kept = [x for x in lines if i is None or owner.get(low(x.strip(strip)), i) == i]
        out.append((i, len(lines), len(lines) - len(kept), hashlib.sha256("\n".join(kept).encode()).hexdigest()))
    return out


@pytest.mark.parametrize("batches,fanout", [(1, 2), (5, 2), (6, 3)])
def test_lines(spark, batches, fanout):
    got = [tuple(r) for r in line_dedup.line_dedup(docs(spark, EDGE), batches=batches, fanout=fanout).collect()]
    assert sorted(got, key=str) == sorted(brute_lines(EDGE), key=str)
    assert line_dedup.line_dedup(docs(spark, []), batches=batches).count() == 0


def test_many_lines_and_texts_that_are_not_sorted(spark):
    """Half of 4,000 lines go; the texts are streamed past the positions and not sorted for the join."""
    rows = [(1, "\n".join(f"a line of text {i}" for i in range(4000))), (2, "\n".join(f"a line of text {i + i % 2 * 10**6}" for i in range(4000)))]
    out = line_dedup.line_dedup(docs(spark, rows))
    assert sorted(tuple(r) for r in out.collect()) == brute_lines(rows)
    assert "ShuffledHashJoin" in (plan := out._jdf.queryExecution().optimizedPlan().toString() + out._jdf.queryExecution().sparkPlan().toString()) and "SortMergeJoin" not in plan


def test_lines_keep_columns(spark):
    d = docs(spark, EDGE)
    assert line_dedup.dedup_documents(d).columns == [*d.columns, "n_lines", "n_dropped"]


def brute_near(rows, words, percent):
    sets = [frozenset(tuple(b[j : j + words]) for j in range(max(1, len(b) - words + 1))) if (b := (t or "").encode().lower().split()) else frozenset() for _, t in rows]
    parent = list(range(len(rows)))

    def root(i):
        while parent[i] != i:
            i = parent[i]
        return i

    for i in range(len(rows)):
        for j in range(i):
            inter = len(sets[i] & sets[j])
            linked = inter and inter * 100 >= percent * (len(sets[i]) + len(sets[j]) - inter)
            if None not in (rows[i][0], rows[j][0]) and (linked or rows[i][0] == rows[j][0] and sets[i] and sets[j]):
                parent[root(i)] = root(j)
    out = []
    for i, (d, _) in enumerate(rows):
        c = None if d is None else min(rows[j][0] for j in range(len(rows)) if rows[j][0] is not None and root(j) == root(i))
        out.append((d, len(sets[i]), c, d is None or c == d))
    return out


def near_rows():
    rng = np.random.default_rng(1)
    base = [f"w{i}" for i in rng.integers(0, 5000, 150)]
    rows = list(EDGE) + [(9, "one two"), (10, "ONE two"), (11, "three"), (40, "one two"), (40, "three")]
    for i in range(12, 36):
        w = list(base)
        for at in rng.integers(0, 150, rng.integers(0, 6)):
            w[at] = f"edit{rng.integers(0, 4)}"
        rows.append((i, " ".join(w)))
    return rows


@pytest.mark.parametrize("words,percent", [(3, 85), (5, 80)])
def test_near_duplicates(spark, words, percent):
    rows = near_rows()
    got = sorted((tuple(r) for r in minhash.near_duplicates(docs(spark, rows), words, percent).collect()), key=str)
    assert got == sorted(brute_near(rows, words, percent), key=str)
    assert minhash.near_duplicates(docs(spark, []), words, percent).count() == 0


def test_least_shared():
    s = minhash.least_shared(64, 0.85)
    tail = lambda s: sum(math.comb(64, i) * 0.85**i * 0.15 ** (64 - i) for i in range(s))
    assert tail(s) <= minhash.MISS < tail(s + 1)


def test_vectors(spark):
    rng = np.random.default_rng(2)
    rows, base = [], rng.normal(size=(12, 8))
    for i in range(90):
        v = base[i % 12] + rng.normal(scale=0.08, size=8)
        rows.append((i, [float(x) for x in v], int(i % 2)))
    rows += [(100, rows[0][1], 0), (101, rows[0][1], 0), (102, None, 0), (103, [0.0] * 8, 0), (104, [float("nan")] * 8, 0), (105, [None] * 8, 0), (106, rows[0][1], None), (107, [], 0), (108, [1.0, 2.0], 0), (None, rows[0][1], 0)]
    df = spark.createDataFrame([(*r, "q") for r in rows], "vec_id long, embedding array<float>, label int, cell string")
    usable = {r[0]: (np.array(np.float32(r[1]), np.float64), r[2]) for r in rows if r[0] is not None and r[1] and r[2] is not None and None not in r[1] and np.isfinite(r[1]).all() and any(r[1])}
    links = {i: {j for j, (w, m) in usable.items() if j != i and m == l and len(w) == len(v) and v @ w / np.linalg.norm(v) / np.linalg.norm(w) >= 0.93} for i, (v, l) in usable.items()}
    want = []
    for i, *_ in rows:
        seen, todo = {i}, [i]
        while todo:
            for j in links.get(todo.pop(), ()):
                if j not in seen:
                    seen.add(j)
                    todo.append(j)
        c = None if i is None else min(seen)
        want.append((i, len(links.get(i, ())), c, i is None or c == i))
    for kw in ({}, {"block_rows": 7, "cell_rows": 6}):
        got = [tuple(r) for r in embeddings.near_duplicates(df, **kw).collect()]
        assert sorted(got, key=str) == sorted(want, key=str)
    assert embeddings.near_duplicates(df.limit(0)).count() == 0


def test_vectors_are_not_copied_to_cells(spark, tmp_path):
    """Vectors near most borders, in several chunks of a label: all links as by brute force, and stored tables of a few times the vectors."""
    rng = np.random.default_rng(5)
    x = rng.normal(size=(1500, 32)).astype(np.float32)
    x[1000:] = x[:500] + rng.normal(scale=0.2, size=(500, 32)).astype(np.float32)
    u = np.asarray(x, np.float64) / np.linalg.norm(np.asarray(x, np.float64), axis=1)[:, None]
    hit = u @ u.T >= 0.93
    scratch, kept = Scratch(spark, "vectors"), []
    scratch.root, save = str(tmp_path), scratch.save
    scratch.save = lambda df, name="t", by=None: (kept.append((name, (out := save(df, name, by)).count())), out)[1]
    df = spark.createDataFrame([(i, v.tolist(), 3) for i, v in enumerate(x)], "vec_id long, embedding array<float>, label int")
    got = {r["vec_id"]: r["n_links"] for r in embeddings.near_duplicates(df, cell_rows=30, chunk_rows=400, scratch=scratch).collect()}
    assert got == {i: int(hit[i].sum()) - 1 for i in range(1500)} and max(got.values()) > 0
    assert all(n <= 1500 for name, n in kept if name != "edges"), kept


def test_license(spark):
    mit = license_scan.TEMPLATES["mit"][0].split()
    rows = [(1, None), (2, ""), (3, "CC BY, and cc-by again; All rights\nreserved."), (4, "x " * 61 + "general public license"), (4, "x " * 61 + "general public license"), (5, " ".join(mit[:-2])), (6, "rights all reserved cc by2"), (7, LONG + " cc by")]
    got = sorted((tuple(r) for r in license_scan.license_scan(docs(spark, rows)).collect()), key=str)
    by = {r[0]: r for r in got}
    assert by[1][1:] == by[2][1:] == (0, 0, None, None, "", "", 0.0)
    assert by[3][1:6] == (9, 3, 0, 6, "cc-by,reserved") and by[3][7] == 1.0
    assert by[4][1:6] == (64, 1, 61, 61, "gpl") and sum(r[0] == 4 for r in got) == 2
    assert by[5][5:7] == ("", "mit") and 0.8 <= by[5][7] < 1
    assert by[6][2] == 0 and by[6][5] == ""
    assert by[7][2:4] == (1, 60_000)
    assert license_scan.license_scan(docs(spark, [])).count() == 0
    bare = license_scan.license_scan(docs(spark, rows), extra={}).collect()
    assert sorted(bare, key=str) == sorted((r[:6] + (r[5], 1.0 if r[2] else 0.0) for r in got), key=str)


@pytest.mark.parametrize("length", [33, 34, 60, 130])
def test_license_templates_of_any_length(spark, length):
    """A verbatim copy at any offset lies inside one block, and every hit is a block that holds enough words."""
    words = [f"law{i}" for i in range(length)]
    rows = [(i, "and " * i + " ".join(words) + " the end") for i in range(0, 2 * license_scan.step_of(length) + 2, 7)] + [(900, " ".join(words[: int(length * 0.75)])), (901, " ".join(words[::-1]))]
    found, hits, _ = license_scan.scan(docs(spark, rows), extra={"long": " ".join(words)})
    best = {r["doc_id"]: r["c"] for r in hits.join(found, "row").groupBy("doc_id").agg({"containment": "max"}).withColumnRenamed("max(containment)", "c").collect()}
    assert best == {i: 1.0 for i, _ in rows if i != 900}


def test_pieces(spark):
    rows = [(1, None), (2, ""), (3, " a  b\n\tc ▁ é😀\x00 "), (3, " a  b\n\tc ▁ é😀\x00 "), (None, "the same text"), (4, "a" * 30_000), (5, LONG)]
    got = pieces.encode(docs(spark, rows)).collect()
    assert all(r["lossless"] for r in got) and [r["n_pieces"] for r in got if r["doc_id"] in (1, 2)] == [0, 0]
    assert len({r["ids_sha256"] for r in got if r["doc_id"] == 3}) == 1
    assert sorted(got, key=str) == sorted(pieces.encode(docs(spark, rows).repartition(3)).collect(), key=str)
    back = {r["doc_id"]: r["text"] for r in pieces.decode(pieces.encode(docs(spark, rows))).collect()}
    assert back[3] == rows[2][1] and back[5] == LONG and back[1] == ""
    assert pieces.encode(docs(spark, [])).count() == 0


def test_long_chunks():
    """Unspaced texts are cut where no piece spans; what stays long is sampled with the same law."""
    p = pieces.Pieces()
    s, table = pieces.Sampler(p), p.table()
    for text in ("今天天气很好" * 300, "x9/Ab" * 400, "a" * 5_000, "é\U0001f600" * 90):
        assert pieces.decode_ids(s.encode(text, 1), table) == text and "".join(s._cuts(text)) == text
    text = "abcdefghijklmnopqrstuvwxyz" * 3
    counts = [np.mean([len(f(k)) for k in range(300)]) for f in (lambda k: s.encode(text, k), lambda k: s._long(" " + text, np.uint64(k)))]
    assert abs(counts[0] - counts[1]) < 0.25


def test_piece_sampling_is_exact():
    p = pieces.Pieces()
    s = pieces.Sampler(p)

    def ways(x):
        return [()] if not x else [(s.trie[x[:i]], *r) for i in range(1, len(x) + 1) if s.trie.get(x[:i], -1) >= 0 for r in ways(x[i:])]

    every = ways(" there")
    w = np.array([np.prod([s.weight[i] for i in x]) for x in every])
    seen = collections.Counter(tuple(x.tolist()) for x in s.encode_many(["there"] * 4000, list(range(4000))))
    long = collections.Counter(tuple(s._long(" there", np.uint64(i))) for i in range(2000))
    assert set(seen) <= set(every) and max(abs(seen[x] / 4000 - q) for x, q in zip(every, w / w.sum())) < 0.03
    assert set(long) <= set(every) and max(abs(long[x] / 2000 - q) for x, q in zip(every, w / w.sum())) < 0.045


ITEM = "A farmer sells 12 kg of apples to Maria for 30 dollars and then buys 5 kg of pears from Tom for 12 dollars at the market."


def brute_leaks(rows, bench, size=8, literals=5, share=0.5):
    """The definition on token lists, without hashes or joins: best place of each pair, by template and, for items of few windows, by surface."""
    def windows(tokens):
        n = min(size, len(tokens))
        return {i: tuple(tokens[i : i + n]) for i in range(len(tokens) - n + 1) if tokens}, n

    def matched(dt, dv, bt, bv, least):
        mine, n = windows(bt)
        mine = {i: w for i, w in mine.items() if sum(t[0] != "\x01" for t in w) >= least}
        theirs = {i: tuple(dt[i : i + n]) for i in range(len(dt) - n + 1)}
        lines = collections.defaultdict(list)
        for s, w in sorted(mine.items()):
            for d, x in theirs.items():
                if x == w:
                    lines[d - s].append(s)
        best = 0
        for centre in lines:
            there, back, good = {}, {}, set()
            for shift in sorted((x for x in lines if abs(x - centre) <= len(bt)), key=lambda x: (-len(lines[x]), abs(x - centre), x)):
                for s in lines[shift]:
                    slots = [(bt[i], bv[i], dv[i + shift]) for i in range(s, s + n) if bt[i][0] == "\x01"]
                    if all(there.get((k, b), d) == d and back.get((k, d), b) == b for k, b, d in slots):
                        there |= {(k, b): d for k, b, d in slots}
                        back |= {(k, d): b for k, b, d in slots}
                        good.add(s)
            best = max(best, len(good))
        return best, len(mine)

    out = set()
    for d, text in rows:
        for i, item in bench:
            if None in (d, i, text, item):
                continue
            (dt, dv), (bt, bv) = decontaminate.canonical(text), decontaminate.canonical(item)
            got, of = matched(dt, dv, bt, bv, literals)
            if of and got >= share * of:
                out.add((d, i))
            if of < decontaminate.FEW:
                ds, bs = decontaminate.surface(text), decontaminate.surface(item)
                got, of = matched(ds, ds, bs, bs, 0)
                if of and got >= share * of:
                    out.add((d, i))
    return out


def test_decontamination_against_brute_force(spark, sf):
    import itertools

    bench = [(r["item_id"], r["text"]) for r in spark.read.parquet(f"{sf}/benchmark.parquet").collect()][:12]
    rng = np.random.default_rng(4)
    rows = [(i, t) for i, (_, t) in enumerate(bench)]
    for k, ((_, a), (_, b)) in enumerate(itertools.pairwise(bench)):
        w, v = a.split(), b.split()
        cut = int(rng.integers(1, len(w)))
        rows.append((100 + k, " ".join(v[:5] + w[:cut] + ["inserted", "words", "here"] + w[cut:] + v[5:])))
        rows.append((200 + k, " ".join(x for i in range(0, len(w), 9) for x in (*w[i : i + 9], *(["filler"] * 60)))))
        rows.append((300 + k, " ".join(w[: cut + 1])))
    rows += [(400, ITEM), (401, ITEM.replace("Maria", "Ines").replace("30", "41")), (402, None), (403, "")]
    bench += [(900, ITEM), (901, "7 + 5 = 12, 9 + 4 = 13, 8 + 6 = 14"), (902, None), (903, "")]
    items = spark.createDataFrame(bench, "item_id long, text string")
    got = {(r["doc_id"], r["item_id"]) for r in decontaminate.leaks(docs(spark, rows), items).collect()}
    assert got == brute_leaks(rows, bench) and len(got) > 20


def test_decontamination(spark):
    changed = ITEM.replace("Maria", "Ines").replace("Tom", "Paul").replace("30", "41").replace("12", "17")
    broken = ITEM.replace("from Tom for 12", "from Tom for 19")
    rows = [(1, None), (2, ""), (3, "Intro text. " + ITEM + " And more."), (4, changed), (5, "Nothing of the kind is said in this text, which is long enough."), (5, ITEM), (6, broken), (None, ITEM), (7, "12 30 5 12 " * 30)]
    bench = spark.createDataFrame([(1, ITEM, "e"), (2, None, "e"), (3, "", "e"), (4, "too short", "e"), (5, "we count six short words here", "e"), (None, ITEM, "e")], "item_id long, text string, doc_id string")
    got = {(r["doc_id"], r["item_id"]): r for r in decontaminate.leaks(docs(spark, rows), bench).collect()}
    assert {(3, 1), (4, 1), (5, 1)} <= set(got) and {d for d, _ in got} <= {3, 4, 5, 6}
    assert got[3, 1]["verbatim"] and not got[4, 1]["verbatim"] and got[3, 1]["share"] == 1.0
    if (6, 1) in got:
        assert got[6, 1]["share"] < 1.0
    wide = {(r["doc_id"], r["item_id"]) for r in decontaminate.leaks(docs(spark, rows), bench, filter_windows=0).collect()}
    assert wide == set(got)
    kept = decontaminate.decontaminate(docs(spark, rows), bench)
    assert kept.columns == docs(spark, []).columns and {r["doc_id"] for r in kept.collect()} >= {None, 1, 2, 7}
    assert decontaminate.leaks(docs(spark, []), bench).count() == decontaminate.leaks(docs(spark, rows), bench.limit(0)).count() == 0


def test_decontamination_of_items_without_literals(spark):
    texts = ["ANSWER THE FOLLOWING QUESTION ABOUT HEAT AND LIGHT IN STARS", "7 + 5 = 12, 9 + 4 = 13, 8 + 6 = 14", "Alice Bob Carol Dave Erin Frank Grace Heidi Ivan", "Name the capital", "今天天气很好，我们去公园散步吧。", "The cat sat on mats", "Ω ≠ ∅"]
    bench = spark.createDataFrame([(i, x, "e") for i, x in enumerate(texts)] + [(3, "quite another text", "e"), (99, " \n", "e")], "item_id long, text string, doc_id string")
    rows = [(i, f"Some words before: {x} And words after.") for i, x in enumerate(texts)] + [(50, "7 - 5 = 12, 9 - 4 = 13, 8 - 6 = 14"), (51, "Nothing of the kind is said here."), (52, None), (53, "老师说今天天气很好，我们去公园散步吧。大家都说好")]
    want = {(i, i) for i in range(len(texts))} | {(53, 4)}
    for kw in ({}, {"filter_windows": 0}):
        got = decontaminate.leaks(docs(spark, rows), bench, **kw).collect()
        assert {(r["doc_id"], r["item_id"]) for r in got} == want and all(r["verbatim"] for r in got)
    assert {r["doc_id"] for r in decontaminate.decontaminate(docs(spark, rows), bench).collect()} == {50, 51, 52}


def test_template_equals_canonical():
    for x in (ITEM, None, "", "10% of 5 km. Bob's A b", "İx 3 Kg %"):
        assert decontaminate.template(x) == decontaminate.canonical(x)[0]


def test_quality(spark, sf):
    d, labels = spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/labels.parquet")
    model = quality.fit(d, labels)
    rows = [(1, None), (2, ""), (3, "!! @@ ## " * 50), (None, "some text"), (6, LONG)]
    got = quality.score(docs(spark, rows), model).collect()
    assert len(got) == len(rows) and all(0 <= r["score"] <= 1 and r["predicted"] == (r["score"] >= 0.3) for r in got)
    truth = {r["doc_id"]: r["quality"] for r in labels.collect()}
    known = [(truth[r["doc_id"]], r["predicted"]) for r in quality.score(d, model).collect() if r["held_out"] and r["doc_id"] in truth]
    assert np.mean([a == b for a, b in known]) >= 0.9
    kept = quality.keep_good(docs(spark, rows), model)
    assert kept.columns == docs(spark, []).columns and kept.count() == sum(r["predicted"] for r in got)
    blind = quality.fit(d.limit(0), labels.limit(0))
    assert {r["score"] for r in quality.score(docs(spark, rows), blind).collect()} == {1.0}
    assert quality.score(docs(spark, []), model).count() == 0


def test_attention_gradient_learns():
    rng = np.random.default_rng(0)
    bags = [rng.normal(size=(rng.integers(1, 9), quality.WIDTH)) for _ in range(400)]
    y = np.array([float(b[:, 0].max() > 1.2) for b in bags])
    m = quality.Attention.fit(bags, y)
    assert np.mean((m.score(bags) > 0.5) == y) > 0.8


def test_language(spark):
    d = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    model = language.fit(d)
    truth = {r["doc_id"]: r["lang"] for r in d.select("doc_id", "lang").collect()}
    got = [r for r in language.identify(d, model).collect() if r["held_out"]]
    assert np.mean([truth[r["doc_id"]] == r["lang_pred"] for r in got]) >= 0.95
    rows = [(1, None), (2, ""), (3, "123 !!"), (4, "the of and in that"), (4, "the of and in that"), (None, "der die das"), (5, LONG)]
    got = sorted(map(tuple, language.identify(docs(spark, rows), model).collect()), key=str)
    assert [r[2:] for r in got if r[0] in (1, 2, 3)] == [("und", 0.0)] * 3 and len(got) == 7
    assert {r["lang_pred"] for r in language.identify(docs(spark, rows), language.fit(d.limit(0))).collect()} == {"und"}
    assert language.identify(docs(spark, []), model).count() == 0


def brute_url(url):
    host = path = ""
    if url and "://" in url:
        rest = url.split("://", 1)[1]
        host = re.match(r"[^/?#]*", rest)[0]
        path = re.match(r"[^?#]*", rest[len(host) :])[0]
        host = "".join(c.lower() if "A" <= c <= "Z" else c for c in host)
    best = None
    for rule in urls.RULES:
        h, _, p = rule.partition("/")
        if (host == h or host.endswith("." + h)) and path.startswith("/" + p) and (best is None or len(rule) > len(best)):
            best = rule
    return host, path, best


def test_urls(spark, sf):
    some = [None, "", "no scheme", "http://", "http://A.NET", "http://a.net/", "https://x.example.net/en/1?q=1://", "http://example.net/EN/", "ftp://example.com/de/#a", "http://notexample.com/de/", "http://org/fr/", "http://a.b.org/fr/x", "http://a.org?fr/", "http://x://y/z\nw", "http://É.Net/x"]
    df = spark.createDataFrame([(i, u, "h", "r") for i, u in enumerate(some)] + [(None, "http://a.net/", "h", "r")], "page_id long, url string, host string, rule string")
    got = {r["page_id"]: r for r in urls.judge(df).collect()}
    for i, u in enumerate(some):
        assert (got[i]["host"], got[i]["path"], got[i]["rule"]) == brute_url(u)
        assert got[i]["verdict"] == (urls.RULES[got[i]["rule"]] if got[i]["rule"] else "block" if got[i]["block_score"] >= 0.5 else "allow")
    assert urls.judge(df.limit(0)).count() == 0 and urls.judge(df, rules={}).count() == len(some) + 1
    pages = spark.read.parquet(f"{sf}/pages.parquet")
    assert urls.judge(pages).count() == pages.count()


def test_urls_held_out_hosts(spark):
    """Trained on some hosts and judged on others, for three parts of the hosts."""
    from pyspark.sql import functions as F

    pages = spark.read.parquet("/root/testdata/sf0.1/pages.parquet").select("page_id", "url")
    rows = urls.parsed(pages, {}).withColumn("verdict", urls.word_labels(F.col("host"))).withColumn("part", F.crc32(F.col("host").cast("binary")) % 3).cache()
    m, y = [], []
    for part in range(3):
        features, trees = urls.fit(rows, labelled=rows.where(F.col("part") != part).select("url", "verdict"))
        held = rows.where(F.col("part") == part).collect()
        m += trees.margin(np.array([features(r["url"], r["host"], r["path"]) for r in held])).tolist()
        y += [r["verdict"] == "block" for r in held]
    m, y = np.array(m), np.array(y)
    assert y.sum() > 5 and np.mean((m >= 0) == y) > 0.98 and np.mean(m[y][:, None] > m[~y][None, :]) > 0.95


def test_urls_long(spark):
    df = spark.createDataFrame([(1, "http://casino.net/" + "a1-" * 200_000), (2, "http://plain.info/x")], "page_id long, url string")
    assert {r["page_id"]: r["verdict"] for r in urls.judge(df).collect()}[1] == "block"


def test_chat(spark, sf):
    turns = spark.read.parquet(f"{sf}/conversations.parquet")
    model = chat.fit(turns)
    out = chat.format_chats(turns, model).collect()
    assert len(out) == turns.count() and np.mean([r["role"] == r["pred_role"] for r in out]) > 0.9
    rows = [(1, 0, "user", "User: hello\nhow are you?", "x"), (1, 1, "assistant", "[Assistant]: fine.", "x"), (1, 1, "assistant", "[Assistant]: fine.", "x"), (None, None, None, None, "x"), (2, 0, "tool", "", "x")]
    df = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string, pos string")
    got = chat.format_chats(df, model).collect()
    assert len(got) == len(rows)
    first = next(r for r in got if r["conv_id"] == 1 and r["turn"] == 0)
    assert first["rendered"] == "<|user|>\nhello\nhow are you?\n<|end|>"
    assert [r["pred_role"] for r in got if r["conv_id"] == 1 and r["turn"] == 1] == ["assistant"] * 2
    assert chat.format_chats(df.limit(0), model).count() == 0 and chat.format_chats(df.limit(0)).count() == 0


def test_chat_held_out(spark):
    """Learned on some conversations, judged on others; the emissions are distributions."""
    from pyspark.sql import functions as F

    turns = spark.read.parquet("/root/testdata/sf0.1/conversations.parquet")
    out = F.crc32(F.col("conv_id").cast("string").cast("binary")) % 5 == 0
    model = chat.fit(turns.where(~out))
    for e in model.emit:
        for kind, values in chat.VALUES.items():
            assert abs(sum(math.exp(e[f"{kind}={v}"]) for v in values) - 1) < 1e-9
    got = chat.format_chats(turns.where(out), model).collect()
    assert len(got) > 500 and np.mean([r["role"] == r["pred_role"] for r in got]) > 0.9


def test_chat_samples_whole_conversations(spark):
    rows = [(c, t, "user" if t % 2 == 0 else "assistant", "x") for c in range(30) for t in range(c % 7 + 1)] + [(99, t, "user", "y") for t in range(200)]
    df = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string")
    seen = []
    learn = chat.RoleModel.learn
    try:
        chat.RoleModel.learn = classmethod(lambda cls, conversations: seen.extend(conversations))
        chat.fit(df, sample_conversations=50, sample_turns=60)
    finally:
        chat.RoleModel.learn = learn
    sizes = sorted(len(c) for c in seen)
    assert sum(sizes) <= 60 and sizes[-1] <= 7 and all([r for r, _, _ in c] == ["user", "assistant"] * (len(c) // 2) + ["user"] * (len(c) % 2) for c in seen)


def test_viterbi_against_all_paths():
    import itertools

    rng = np.random.default_rng(2)
    n = len(chat.STATES)
    for length in (1, 2, 4):
        e, enter, move = rng.normal(size=(length, n)), rng.normal(size=n), rng.normal(size=(n, n))
        score = lambda p: enter[p[0]] + sum(e[i][s] for i, s in enumerate(p)) + sum(move[a, b] for a, b in itertools.pairwise(p))  # noqa: B023, E731
        every = list(itertools.product(range(n), repeat=length))
        assert tuple(chat.viterbi(e, enter, move)) == max(every, key=score)
        assert tuple(chat.viterbi(e, enter, move, 3)) == max((p for p in every if p[-1] == 3), key=score)


def test_chat_transcript_in_one_row(spark, sf):
    model = chat.fit(spark.read.parquet(f"{sf}/conversations.parquet"))
    rows = [(1, 0, None, "User: hi\nAssistant: hello\nUser: bye"), (2, 0, "user", "Which one is right?\nplan b is nice\nwe think so"), (3, 0, "", "Human: hi there\nhow are you?\nAI: fine.\nthanks\nHuman: bye"), (4, 0, "user", "Choose one:\nA: red\nQ: blue"), (5, 0, "", "Q: why?\nA: so.")]
    df = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string")
    got = {r["conv_id"]: r["rendered"] for r in chat.format_chats(df, model).collect()}
    assert got[1] == "<|user|>\nhi\n<|end|>\n<|assistant|>\nhello\n<|end|>\n<|user|>\nbye\n<|end|>"
    assert got[2].split("\n")[1:] == [*rows[1][3].split("\n"), "<|end|>"]
    assert got[3] == "<|user|>\nhi there\nhow are you?\n<|end|>\n<|assistant|>\nfine.\nthanks\n<|end|>\n<|user|>\nbye\n<|end|>"
    assert got[4].split("\n")[1:] == ["Choose one:", "A: red", "Q: blue", "<|end|>"]
    assert got[5] == "<|user|>\nwhy?\n<|end|>\n<|assistant|>\nso.\n<|end|>"
    line = [(5, 0, 0, "A: the first", 0, "user", "user", True), (5, 1, 0, "A: kept", 0, "user", "user", False), (5, 2, 0, "said", 0, "user", "assistant", False)]
    lines = spark.createDataFrame(line, "conv long, pos long, at long, line string, turn long, role string, pred string, opens boolean")
    assert chat.render(lines, Scratch(spark, "t")).first()["rendered"] == "<|user|>\nthe first\nA: kept\n<|end|>\n<|assistant|>\nsaid\n<|end|>"


@pytest.mark.parametrize("block", [3, 10])
def test_chat_blocks_equal_one_pass(spark, sf, block):
    from pyspark.sql import functions as F

    turns = spark.read.parquet(f"{sf}/conversations.parquet").withColumn("conv_id", F.lit(7).cast("long"))
    model = chat.fit(turns)
    run = lambda n: sorted((r["pos"], r["line"], r["pred"], r["opens"]) for r in chat.recover_roles(turns, model, n).collect())
    whole = run(block)
    lines = [(r[0], r[1]) for r in whole]
    assert [p for p, _ in lines] == list(range(len(lines))) and whole == run(10**6)
