"""Each stage of the pipeline on its own input, against brute force or an independent reading of its result."""

import collections
import importlib

import corpus_pipeline as cp
from graphsum.llm import decontaminate, pieces, quality
from graphsum.sources.scratch import Scratch

brute = importlib.import_module("tests.llm.test_operators")


def groups(versions, words=5, percent=80):
    """doc_id -> smallest doc_id linked, by comparing all pairs of (doc_id, text)."""
    versions = list(versions)
    sets = [(d, frozenset(tuple(b[j : j + words]) for j in range(max(1, len(b) - words + 1)))) for d, t in versions if (b := (t or "").encode().lower().split())]
    head = {d: d for d, _ in versions}

    def root(d):
        while head[d] != d:
            d = head[d]
        return d

    for i, (a, x) in enumerate(sets):
        for b, y in sets[:i]:
            inter = len(x & y)
            if a != b and inter * 100 >= percent * (len(x) + len(y) - inter):
                lo, hi = sorted((root(a), root(b)))
                head[hi] = lo
    return {d: root(d) for d in head}


def kept_after(now, was):
    """What ``keep_one_version`` has to keep of ``now`` (id -> text) with earlier texts ``was``."""
    empty = {d for d in now if not (now[d] or "").strip(" \t\n\x0b\x0c\r") and (was[d] or "").strip(" \t\n\x0b\x0c\r")}
    left = [d for d, c in groups(now.items()).items() if d == c]
    members = collections.defaultdict(list)
    for d, c in groups([(d, was[d]) for d in left]).items():
        members[c].append(d)
    return sorted(min(set(m) - empty) for m in members.values() if set(m) - empty)


def test_stages(spark, sf):
    s = Scratch(spark, "stages")
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    texts = lambda df: {r["doc_id"]: r["text"] for r in df.select("doc_id", "text").collect()}
    good = s.save(cp.quality_stage(spark, docs, sf), "a")
    truth = {r["doc_id"]: r["quality"] for r in spark.read.parquet(f"{sf}/labels.parquet").collect()}
    labelled = [(truth[d], d in texts(good)) for d in texts(docs) if d in truth]
    assert sum(bool(a) == b for a, b in labelled) >= 0.9 * len(labelled) and good.columns == docs.columns
    model = quality.fit(docs, spark.read.parquet(f"{sf}/labels.parquet"))
    scores = {r["doc_id"]: float(model.score([quality.describe(r["text"])])[0]) for r in docs.collect()}
    assert {d for d, x in scores.items() if x >= quality.THRESHOLD} == set(texts(good))

    lines = s.save(cp.line_stage(spark, good, sf), "b")
    rows = sorted(texts(good).items())
    owner = {}
    strip, low = " \t\n\x0b\x0c\r", lambda x: "".join(c.lower() if "A" <= c <= "Z" else c for c in x)
    for d, t in rows:
        for line in (t or "").split("\n"):
            owner.setdefault(low(line.strip(strip)), d)
    want = {d: "\n".join(x for x in (t or "").split("\n") if len(low(x.strip(strip))) < 10 or owner[low(x.strip(strip))] == d) for d, t in rows}
    assert texts(lines) == want and lines.schema == docs.schema

    near = s.save(cp.near_dedup_stage(spark, lines, sf), "c")
    assert sorted(texts(near)) == kept_after(want, texts(docs)) and near.columns == docs.columns
    assert all(t.strip() for t in texts(near).values())

    clean = s.save(cp.decontamination_stage(spark, near, sf), "d")
    bench = [(r["item_id"], r["text"]) for r in spark.read.parquet(f"{sf}/benchmark.parquet").collect()]
    leaked = {d for d, _ in brute.brute_leaks(sorted(texts(near).items()), bench)}
    assert leaked and set(texts(near)) - set(texts(clean)) == leaked and clean.columns == docs.columns

    out = {r["doc_id"]: r["ids"] for r in cp.encoding_stage(spark, clean, sf).collect()}
    table = pieces.Pieces().table()
    assert {d: pieces.decode_ids(ids, table) if ids else "" for d, ids in out.items()} == texts(clean)


def test_copies_that_lines_emptied(spark, tmp_path):
    """Near copies are found by what they were; the group stays with a member that still has text."""
    line = lambda k, n=12: " ".join(f"w{k}x{i}" for i in range(n))
    body = [line(k) for k in range(10)]
    rows = [(10, body[0] + "\n" + body[1]), (11, "\n".join(body[2:])), (20, "\n".join(body)), (21, "\n".join([*body, "a tail of its own"])), (30, "\n".join(body[2:])), (40, ""), (41, None), (50, line(77)), (50, line(77)), (60, line(88, 40))]
    docs = spark.createDataFrame([(i, t, "en", "s", None if t is None else len(t), "x") for i, t in rows], "doc_id long, text string, lang string, source string, n_chars long, h string")
    docs.write.parquet(f"{tmp_path}/documents.parquet")
    lines = Scratch(spark, "t").save(cp.line_stage(spark, docs, str(tmp_path)), "lines")
    now, was = {r["doc_id"]: r["text"] for r in lines.collect()}, dict(rows)
    assert now[20] == "" and now[30] == "" and now[21] == "a tail of its own"
    kept = cp.near_dedup_stage(spark, lines, str(tmp_path))
    assert sorted({r["doc_id"] for r in kept.collect()}) == kept_after(now, was) == [10, 11, 21, 40, 41, 50, 60]
    assert kept.where("doc_id = 50").count() == 2


def test_stages_on_odd_tables(spark, tmp_path):
    """Nulls, blank and repeated rows, and empty tables go through all stages."""
    schema = "doc_id long, text string, lang string, source string, n_chars long, component string, blank string"
    text = " ".join(f"plain word{i}" for i in range(50))
    full = spark.createDataFrame([(None, text, None, None, None, "a", "b"), (1, None, None, None, None, "a", "b"), (2, "", "en", "s", 0, "a", "b"), (3, text, "en", "s", 9, "a", "b"), (3, text, "en", "s", 9, "a", "b"), (4, text + " more", "en", "s", 9, "a", "b")], schema)
    for name, docs in (("full", full), ("none", full.limit(0))):
        at = f"{tmp_path}/{name}"
        docs.write.parquet(f"{at}/documents.parquet")
        spark.createDataFrame([], "doc_id long, quality int, toxic int").write.parquet(f"{at}/labels.parquet")
        spark.createDataFrame([(1, None), (None, text)], "item_id long, text string").write.parquet(f"{at}/benchmark.parquet")
        got = sorted((r["doc_id"] for r in cp.run(spark, at).collect()), key=str)
        assert got == ([1, 2, 3, 3, None] if name == "full" else [])


def test_names():
    assert [n for n, _ in cp.STAGES] == ["quality", "lines", "near-duplicates", "decontamination", "pieces"] and cp.ORACLE_SQL is None
