"""Corpus operators against brute force, with nulls, empty and repeated rows, and extra columns."""

import collections
import hashlib
import itertools
import re
import zlib

import numpy as np
import pyarrow as pa
import pytest

from factor_engine.llm import bpe, components, decontaminate, licenses, line_dedup, merkle, near_dedup, quality, sharding, substring, toxicity, training
from factor_engine.llm.tokens import words

WORD = re.compile(r"[^\x20\x09-\x0d]+")
LONG = " ".join(f"w{i}" for i in range(130))
TEXTS = [
    (1, LONG), (2, "intro " + LONG + " tail"), (3, None), (4, ""), (5, LONG), (5, LONG), (6, "a\nb\nc\nd"), (7, "x\na\nb\nc\ny"), (8, "a\nb"), (None, "orphan text\nCC BY all rights reserved"),
    (9, "Licensed under the Apache License, Version 2.0.\nThe General Public License"), (10, "é ñ " * 400), (11, "short"), (12, "one two three"), (13, "one two three"),
]


@pytest.fixture(scope="module")
def docs(spark):
    return spark.createDataFrame([(i, t, "clash", "clash", 0) for i, t in TEXTS], "doc_id long, text string, mark string, starts string, leaked_items int")


@pytest.fixture(scope="module")
def empty(spark):
    return spark.createDataFrame([], "doc_id long, text string")


def bag(text, n=5):
    w = WORD.findall(text or "")
    return collections.Counter(tuple(w[k : k + n]) for k in range(len(w) - n + 1)) if len(w) >= n else collections.Counter([tuple(w)] if w else [])


def test_substring_dedup(docs, empty):
    first = {}
    for i, t in TEXTS:
        w = WORD.findall(t or "")
        for k in range(len(w) - 49):
            key = tuple(w[k : k + 50])
            first[key] = min(first.get(key, 1e9), -1 if i is None else i)
    want = collections.Counter()
    for i, t in TEXTS:
        w = WORD.findall(t or "")
        gone = set()
        for k in range(len(w) - 49):
            if first[tuple(w[k : k + 50])] < (-1 if i is None else i):
                gone.update(range(k, k + 50))
        want[(i, len(w), len(gone), " ".join(x for k, x in enumerate(w) if k not in gone))] += 1
    for rows in (50_000, 0):  # 0: every group takes whole windows as prefixes
        found = substring.dedup_substrings(docs, group_rows=rows).collect()
        assert collections.Counter(tuple(r)[:4] for r in found) == want
        assert all(sum(p["to"] - p["from"] for p in r["passages"]) == r["n_removed"] for r in found)
    assert [tuple(p) for r in found if r["doc_id"] == 2 for p in r["passages"]] == [(1, 131)]
    assert substring.dedup_substrings(empty).count() == 0


def test_substrings_around_one_anchor(spark):
    """Passages that share their middle but not what stands around it, so that one prefix has many contexts."""
    rng = np.random.default_rng(1)
    core = [f"c{k}" for k in range(12)]
    sides = [[f"{s}{j}-{k}" for k in range(45)] for j in range(4) for s in "lr"]
    texts = []
    for i in range(60):
        left, right = sides[2 * int(rng.integers(0, 4))], sides[2 * int(rng.integers(0, 4)) + 1]
        a, b = int(rng.integers(0, 45)), int(rng.integers(1, 46))
        texts.append((i, " ".join([f"own{i}", *left[a:], *core, *right[:b], f"end{i}"])))
    first = {}
    split = {i: WORD.findall(t) for i, t in texts}
    for i, w in split.items():
        for k in range(len(w) - 49):
            first.setdefault(tuple(w[k : k + 50]), i)
    want = {}
    for i, w in split.items():
        gone = set()
        for k in range(len(w) - 49):
            if first[tuple(w[k : k + 50])] < i:
                gone.update(range(k, k + 50))
        want[i] = " ".join(x for k, x in enumerate(w) if k not in gone)
    df = spark.createDataFrame(texts, "doc_id long, text string")
    for rows in (50_000, 5):
        assert {r["doc_id"]: r["kept"] for r in substring.dedup_substrings(df, group_rows=rows).collect()} == want


def test_sharding(docs, empty):
    rows = sharding.shard_documents(docs, 4).collect()
    assert len(rows) == len(TEXTS) and all(0 <= r["shard"] < 4 for r in rows)
    for s in range(4):
        slots = sorted(r["slot"] for r in rows if r["shard"] == s)
        assert slots == list(range(len(slots)))
    assert sharding.shard_documents(empty, 4).count() == 0
    want = collections.Counter((i, len((t or "").encode()) + 16, zlib.crc32((t or "").encode())) for i, t in TEXTS)
    assert collections.Counter((r["doc_id"], r["size"], r["text_crc32"]) for r in rows) == want


def test_shards_of_the_documents(spark):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    texts = {r["doc_id"]: (r["text"] or "").encode() for r in docs.select("doc_id", "text").collect()}
    rows = sharding.shard_documents(docs.select("doc_id", "text").repartition(7), 40).collect()
    assert {(r["doc_id"], r["size"], r["text_crc32"]) for r in rows} == {(i, len(t) + 16, zlib.crc32(t)) for i, t in texts.items()} and len(rows) == len(texts)
    held, slots = collections.Counter(), collections.defaultdict(list)
    for r in rows:
        held[r["shard"]] += r["size"]
        slots[r["shard"]].append(r["slot"])
    share, longest = sum(held.values()) / 40, max(r["size"] for r in rows)
    assert set(held) == set(range(40)) and all(abs(x - share) <= longest + 0.01 * share for x in held.values())
    assert all(sorted(x) == list(range(len(x))) for x in slots.values())
    again = {(r["doc_id"], r["shard"], r["slot"]) for r in sharding.shard_documents(docs.select("doc_id", "text"), 40).collect()}
    assert again == {(r["doc_id"], r["shard"], r["slot"]) for r in rows}


def test_splitters_meet_the_tolerance(spark):
    keys = spark.range(20_000).selectExpr("(id * 7919 % 20011) * 1000003 as key", "1 + id % 7 as weight")
    cuts = sharding.histogram_splitters(keys, 8, 0.01)
    got = keys.select(sharding.part_of(keys["key"], cuts).alias("p"), "weight").groupBy("p").sum("weight").collect()
    total = sum(r[1] for r in got)
    assert len(got) == 8 and all(abs(r[1] - total / 8) <= 0.02 * total / 8 + 7 for r in got)


@pytest.mark.parametrize("run", [1, 2, 3])
def test_line_dedup(docs, empty, run):
    rows = {(i, t or "") for i, t in TEXTS}
    order = sorted(rows, key=lambda r: (-1 if r[0] is None else r[0], r[1]))
    seen, want = set(), {}
    for i, t in order:
        lines = t.split("\n")
        gone = set()
        for k in range(len(lines) - run + 1):
            key = tuple(lines[k : k + run])
            if key in seen:
                gone.update(range(k, k + run))
            seen.add(key)
        want[i, t] = "\n".join(x for k, x in enumerate(lines) if k not in gone)
    got = line_dedup.dedup_lines(docs, run)
    assert set(got.columns) == {*docs.columns, "n_lines", "n_removed", "n_runs", "longest_run"}
    assert collections.Counter((r["doc_id"], r["text"] or "") for r in got.collect()) == collections.Counter((i, want[i, t or ""]) for i, t in TEXTS)
    assert line_dedup.dedup_lines(empty, run).count() == 0


def test_repeated_runs(docs, empty):
    runs = {(r["doc_id"], r["first_line"], r["n_lines"], r["origin_id"], r["origin_line"]) for r in line_dedup.repeated_runs(docs, 2).collect()}
    assert runs == {(7, 1, 3, 6, 0), (8, 0, 2, 6, 0)}
    assert line_dedup.repeated_runs(empty, 2).count() == 0


@pytest.mark.parametrize("least", [2, 3])
def test_runs_are_as_long_as_they_agree(spark, least):
    rng = np.random.default_rng(3)
    texts, pool = [], [f"l{k}" for k in range(6)]
    for i in range(40):
        lines = [str(x) for x in rng.choice(pool, 12)] if i % 2 else [f"u{i}-{k}" for k in range(30)]
        if i > 4 and i % 2 == 0:
            a, n = int(rng.integers(0, 20)), int(rng.integers(2, 11))
            source = texts[int(rng.integers(0, i))][1].split("\n")
            lines[a : a + n] = source[a : a + n]
        texts.append((i, "\n".join(lines)))
    split = {i: t.split("\n") for i, t in texts}
    got = line_dedup.repeated_runs(spark.createDataFrame(texts, "doc_id long, text string"), least).collect()
    covered = collections.defaultdict(set)
    for r in got:
        own, origin = split[r["doc_id"]][r["first_line"] :], split[r["origin_id"]][r["origin_line"] :]
        n = 0
        while n < min(len(own), len(origin)) and own[n] == origin[n]:
            n += 1
        assert n == r["n_lines"] >= least and (r["origin_id"], r["origin_line"]) < (r["doc_id"], r["first_line"])
        covered[r["doc_id"]].update(range(r["first_line"], r["first_line"] + n))
    seen, want = set(), collections.defaultdict(set)
    for i, lines in split.items():
        for k in range(len(lines) - least + 1):
            key = tuple(lines[k : k + least])
            if key in seen:
                want[i].update(range(k, k + least))
            seen.add(key)
    assert covered == want


def test_hot_lines_are_spread(spark, monkeypatch):
    from factor_engine.llm import base

    monkeypatch.setattr(base, "HOT_ROWS", 10)
    rows = [(i, "hot\nhot\nx" + "\nhot" * (i % 5)) for i in range(60)]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    hot = {tuple(r) for r in line_dedup.dedup_lines(df).collect()}
    monkeypatch.setattr(base, "HOT_ROWS", 10_000)
    assert hot == {tuple(r) for r in line_dedup.dedup_lines(df).collect()}


def test_single_lines(spark):
    rows = [(1, "a\n\nb\nsame line"), (2, "c\n\nsame line\nd"), (3, "same line"), (4, "e\n \n\nb"), (5, "p\n\nb\nq")]
    got = line_dedup.dedup_lines(spark.createDataFrame(rows, "doc_id long, text string"), 2, single=True).collect()
    assert {r["doc_id"]: (r["text"], r["n_removed"]) for r in got} == {1: (rows[0][1], 0), 2: ("c\n\nd", 1), 3: ("", 1), 4: ("e\n ", 2), 5: ("p\nq", 2)}


def test_pipeline_removes_single_lines(spark):
    import corpus_pipeline

    boiler = "one passage on a line " * 12
    rows = [(k, f"own {k}\n{boiler}\ntail {k}", 0) for k in range(3)]
    got = corpus_pipeline.drop_repeated_lines(spark, spark.createDataFrame(rows, "doc_id long, text string, n_chars long"), "").collect()
    assert {r["doc_id"]: r["text"] for r in got} == {0: rows[0][1], 1: "own 1\ntail 1", 2: "own 2\ntail 2"}


def test_pipeline_drops_only_whole_copies(spark):
    import corpus_pipeline

    rows = [(None, "z\ny"), (1, "a\nb"), (2, "c\nd"), (3, "a\nb\nc\nd"), (4, "a\nb"), (5, "\n\n"), (6, "b\n\n"), (7, "z\ny"), (8, "")]
    got = corpus_pipeline.drop_repeated_lines(spark, spark.createDataFrame([(*r, len(r[1])) for r in rows], "doc_id long, text string, n_chars long"), "").collect()
    assert {r["doc_id"]: (r["text"], r["n_chars"]) for r in got} == {None: ("z\ny", 3), 1: ("a\nb", 3), 2: ("c\nd", 3), 3: ("", 0), 5: ("", 0), 6: ("", 0), 8: ("", 0)}


def test_licenses(docs, empty):
    rows = {r["doc_id"]: r for r in licenses.scan_licenses(docs).collect()}
    assert rows[None]["base_labels"] == "cc-by,reserved" and rows[None]["n_base"] == 2 and rows[None]["score"] == 1.0
    assert rows[9]["base_labels"] == "gpl" and rows[9]["labels"] == "apache,gpl" and rows[9]["best"]["apache"] == 1.0
    assert rows[3]["n_words"] == 0 and rows[3]["labels"] == "" and rows[3]["score"] == 0.0
    assert licenses.scan_licenses(empty).count() == 0


def test_wrapped_notices(spark):
    mit = "Permission is hereby granted, free of charge, to any person obtaining a copy\nof this software and associated documentation files (the 'Software'), to deal"
    bsd = " * Redistribution and use in source and binary forms, with or without\n * modification, are permitted provided that the following conditions\n * are met:"
    far = "Permission is hereby granted, free of charge\n" + "x\n" * 9 + "to any person obtaining a copy of this software and associated documentation files"
    rows = [(1, "first line\n" + mit + "\nlast"), (2, bsd), (3, far), (4, mit.replace("\n", " ")), (4, mit.replace("\n", " ")), (None, bsd)]
    got = licenses.scan_licenses(spark.createDataFrame(rows, "doc_id long, text string")).collect()
    assert sorted((r["doc_id"] or 0, r["labels"], r["score"]) for r in got) == [(0, "bsd", 1.0), (1, "mit", 1.0), (2, "bsd", 1.0), (3, "", 0.0), (4, "mit", 1.0), (4, "mit", 1.0)]


def test_license_join_against_all_pairs(spark):
    rng = np.random.default_rng(2)
    pool = [f"w{k}" for k in range(14)]
    templates = {f"t{k}": " ".join(rng.choice(pool, 3 + k)) for k in range(6)}
    rows = [(i, "\n".join(" ".join(rng.choice(pool, int(rng.integers(0, 5)))) for _ in range(int(rng.integers(1, 9))))) for i in range(80)]
    got = {r["doc_id"]: r["best"] for r in licenses.scan_licenses(spark.createDataFrame(rows, "doc_id long, text string"), 0.7, templates, 3).collect()}
    for i, t in rows:
        lines, want = t.split("\n"), {}
        for label, text in templates.items():
            own = set(text.split())
            held = max(len(own & set(" ".join(lines[k : k + 3]).split())) for k in range(len(lines)))
            if held >= np.ceil(0.7 * len(own) - 1e-9):
                want[label] = held / len(own)
        assert got[i] == pytest.approx(want)


def leaves_of(t):
    """Sections of paragraphs of leaves, by content."""
    out = [[[("head", i, t[:32][4 * i : 4 * i + 4]) for i in range(-(-len(t[:32]) // 4))]]]
    rest, at, cut = t[32:], 0, lambda x, kind: [(kind, x[k : k + 32]) for k in range(0, len(x), 32)]
    for gap in re.finditer(r"\n[ \t]*\n\s*", rest, re.ASCII):
        out.append([cut(p, "text") for p in rest[at : gap.start()].split("\n")] + ([] if gap.group() == "\n\n" else [cut(gap.group(), "gap")]))
        at = gap.end()
    return [*out, [cut(p, "text") for p in rest[at:].split("\n")]]


def test_merkle_against_leaves(spark):
    docs = spark.read.parquet("/root/testdata/sf0.001/documents.parquet").select("doc_id", "text")
    texts = sorted(((r["doc_id"], r["text"] or "") for r in docs.collect()), reverse=True)
    follow = dict(zip(texts, texts[1:] + texts[:1], strict=True))
    got = {r["doc_id"]: r for r in merkle.edit_study(docs).collect()}
    flat = lambda tree: {x for s in tree for p in s for x in p}
    near = lambda a, b: len(flat(a) & flat(b)) / max(len(flat(a)), len(flat(b)), 1)
    for i, t in texts:
        take, after = len(t) // 3, follow[i, t][1]
        tree, edited = leaves_of(t), leaves_of(t[: len(t) - take] + after[:take])
        row, at = got[i], lambda tree, j, k: tree[j][k] if j < len(tree) and k < len(tree[j]) else None
        assert row["near_edited"] == pytest.approx(near(tree, edited)) and row["near_next"] == pytest.approx(near(tree, leaves_of(after)))
        parted = [(j, k) for j in range(max(len(tree), len(edited))) for k in range(max(len(x[j]) if j < len(x) else 0 for x in (tree, edited))) if at(tree, j, k) != at(edited, j, k)]
        assert row["n_differing"] == len(parted)
        assert (row["first_section"], row["first_paragraph"]) == (parted[0] if parted else (None, None))


def test_merkle(docs, empty):
    rows = merkle.edit_study(docs).collect()
    distinct = sorted({(i, t or "") for i, t in TEXTS}, key=lambda r: -1e9 if r[0] is None else r[0], reverse=True)
    follow = dict(zip(distinct, distinct[1:] + distinct[:1], strict=True))
    want = collections.Counter()
    for i, t in TEXTS:
        t = t or ""
        take = len(t) // 3
        edited = t[: len(t) - take] + follow[i, t][1][:take]
        want[i, len(t), hashlib.sha256(edited.encode()).hexdigest()] += 1
    assert collections.Counter((r["doc_id"], r["n_chars"], r["edited_sha256"]) for r in rows) == want
    by_text = {}
    for r in merkle.fingerprints(docs).join(docs.select("doc_id", "text"), "doc_id").collect():
        assert by_text.setdefault(r["text"], r["fingerprint"]) == r["fingerprint"]
    assert len(set(by_text.values())) == len(by_text) - (None in by_text and "" in by_text)
    assert all(r["near_edited"] >= r["near_next"] for r in rows if r["doc_id"] in (1, 2, 10))
    assert merkle.edit_study(empty).count() == 0


def test_merkle_hashes_all_characters(spark):
    tails = ["abc\ndef", "abc\r\ndef", "abc\rdef", "abc\r\rdef", "abc\u2028def", "abc\u0085def", "p\n\nq", "p\n \nq", "p\n\n\n\n q", "p\n\n\tq", "p\n\nq\n\n", "p\n\nq\n\n\n", "p\n\n", "p\n\n\n", "\n\n", "\n\n\n", ""]
    df = spark.createDataFrame([(k, "x" * 32 + t) for k, t in enumerate(tails)], "doc_id long, text string")
    made = [r["fingerprint"] for r in merkle.fingerprints(df).collect()]
    assert len({f.split(":")[0] for f in made}) == len(tails)
    long = ["x" * 32 + t for t in ("abc\r\n\ndef", "abc\n\n  def")]
    pair = spark.createDataFrame([tuple(long)], "a string, b string")
    alike = pair.select(merkle.likeness(merkle.leaf_codes(merkle.tree(pair["a"])), merkle.leaf_codes(merkle.tree(pair["b"])))).first()[0]
    assert alike < 1


def test_differing_branches(spark):
    df = spark.createDataFrame([("a" * 40 + "\nb\nc", "a" * 40 + "\nb\nX")], "a string, b string")
    found = df.select(merkle.differing_branches(merkle.tree(df["a"]), merkle.tree(df["b"])).alias("d")).first()["d"]
    assert [(x["section"], x["paragraph"]) for x in found] == [(1, 2)]


def brute_classes(texts, least=0.8):
    bags = [bag(t) for _, t in texts]
    parent = list(range(len(texts)))

    def top(k):
        while parent[k] != k:
            k = parent[k]
        return k

    for a in range(len(texts)):
        for b in range(a):
            lo, hi = sum((bags[a] & bags[b]).values()), sum((bags[a] | bags[b]).values())
            if (texts[a][1] or "") == (texts[b][1] or "") or texts[a][0] == texts[b][0] or (hi and lo >= least * hi):
                parent[max(top(a), top(b))] = min(top(a), top(b))
    groups = collections.defaultdict(list)
    for k in range(len(texts)):
        groups[top(k)].append(k)
    return {frozenset(texts[k][0] for k in g) for g in groups.values()}


def test_near_duplicates(spark, docs, empty, monkeypatch):
    base = [f"t{i}" for i in range(200)]
    family = [(100 + k, " ".join(base[:k] + ["x"] * k + base[2 * k :])) for k in range(12)]
    texts = TEXTS + family
    df = spark.createDataFrame([(i, t) for i, t in texts], "doc_id long, text string")
    for small, block in ((16, 512), (1, 3)):
        monkeypatch.setattr(near_dedup, "SMALL_BUCKET", small)
        monkeypatch.setattr(near_dedup, "BLOCK", block)
        rows = near_dedup.near_duplicates(df).collect()
        groups = collections.defaultdict(set)
        for r in rows:
            groups[r["class_id"]].add(r["doc_id"])
        assert {frozenset(g) for g in groups.values()} == brute_classes(texts)
    kept = near_dedup.keep_one(df, near_dedup.near_duplicates(df)).collect()
    assert len(kept) == len(groups)
    assert near_dedup.near_duplicates(empty).count() == 0


def test_rows_that_only_share_an_id_stay_apart(spark):
    a, b, c = ("".join(f"{x}{k} " for k in range(60)) for x in "abc")
    rows = [(None, a), (None, b), (None, b), (5, a), (7, b + "end"), (9, c), (9, a + "end"), (9, c)]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    found = near_dedup.near_duplicates(df)
    groups = collections.defaultdict(set)
    for r in found.join(df.select(near_dedup.row_mark().alias("mark"), "text").distinct(), "mark").collect():
        groups[r["class_id"], r["class_mark"]].add((r["doc_id"], r["text"]))
    assert sorted(map(len, groups.values())) == [1, 2, 3]
    assert collections.Counter(tuple(r) for r in near_dedup.keep_one(df, found).collect()) == collections.Counter([(None, a), (None, b), (9, c)])


def test_few_edges_take_few_jobs(spark):
    path = np.random.default_rng(3).permutation(300).tolist()
    edges = [*itertools.pairwise(path), (500, 501), (501, 500), (502, 501), (502, 502), (700, 700)]
    df = spark.createDataFrame(edges, "a long, b long")
    want = dict.fromkeys(path, 0) | {500: 500, 501: 500, 502: 500}
    spark.sparkContext.setJobGroup("few-edges", "")
    got = components.components(df).collect()
    jobs = spark.sparkContext.statusTracker().getJobIdsForGroup("few-edges")
    spark.sparkContext.setLocalProperty("spark.jobGroup.id", None)
    assert len(got) == len(want) and {r["node"]: r["component"] for r in got} == want
    assert len(jobs) <= 8
    assert components.components(df.where("a = b")).count() == 0


@pytest.mark.parametrize("in_task", [0, 303])
def test_components_by_stars_and_in_one_task(spark, in_task):
    rng = np.random.default_rng(in_task)
    edges = [(int(a), int(b)) for a, b in rng.integers(-200, 200, (150, 2))] + [(1000, k) for k in range(1001, 1100)]
    near = {}
    for a, b in edges:
        if a != b:
            joined = near.get(a, {a}) | near.get(b, {b})
            near.update(dict.fromkeys(joined, joined))
    got = components.components(spark.createDataFrame(edges, "a long, b long"), in_task).collect()
    assert len(got) == len(near) and {r["node"]: r["component"] for r in got} == {x: min(c) for x, c in near.items()}


def test_classes_are_worked_out_once(spark):
    ran = spark.sparkContext.accumulator(0)
    df = spark.createDataFrame([(1, "a"), (2, "b"), (2, "b")], "doc_id long, text string").coalesce(1)
    classes = near_dedup.near_duplicates(df)

    def counted(batches):
        ran.add(1)
        yield from batches

    kept = near_dedup.keep_one(df, classes.coalesce(1).mapInArrow(counted, classes.schema)).collect()
    assert sorted(r["doc_id"] for r in kept) == [1, 2] and ran.value == 1


def test_bag_signatures_estimate_weighted_similarity():
    rng, gaps = np.random.default_rng(4), []
    for _ in range(20):
        codes = rng.integers(0, 2**63, 300).astype(np.uint64)
        a, b = rng.integers(0, 5, 300), rng.integers(0, 5, 300)
        row, c, w = np.repeat([0, 1], 300), np.tile(codes, 2), np.concatenate([a, b])
        s = near_dedup.bag_signatures(row[w > 0], c[w > 0], w[w > 0], 2, 512)
        gaps.append((s[0] == s[1]).mean() - np.minimum(a, b).sum() / np.maximum(a, b).sum())
    assert abs(np.mean(gaps)) < 0.02


def test_decontamination(spark, docs, empty):
    item = "Tom buys 12 apples and 7 pears at the old market while Anna waits for 3 hours near the station"
    bench = spark.createDataFrame([(1, item), (2, None), (3, "tiny")], "item_id long, text string")
    swapped = item.replace("12", "45").replace("Tom", "Tim").replace("Anna", "Ella")
    mixed = "so Bob buys 9 apples and 9 pears. " * 3
    rows = [(1, "before " + item + " after"), (2, "see: " + swapped), (3, mixed), (4, None), (5, item.upper()[:30])]
    marked = decontaminate.mark_documents(spark.createDataFrame(rows, "doc_id long, text string"), bench)
    assert {r["doc_id"]: r["leaked_items"] for r in marked.collect()} == {1: [1], 2: [1], 3: [], 4: [], 5: []}
    joined = decontaminate.contaminated(spark.createDataFrame(rows, "doc_id long, text string"), bench, most=0)
    assert {r["doc_id"] for r in joined.collect()} == {1, 2}
    assert all(r["leaked_items"] == [] for r in decontaminate.mark_documents(docs, bench).collect())
    assert decontaminate.mark_documents(empty, bench).count() == 0


def test_slot_consistency(spark):
    item = "A shop sells 12 red apples and 7 green pears and 3 yellow plums to the man at the door"
    bench = spark.createDataFrame([(1, item)], "item_id long, text string")
    fill = lambda *x: item.replace("12", x[0]).replace("7", x[1]).replace("3", x[2])
    rows = [(1, fill("45", "9", "8")), (2, fill("5", "5", "5")), (3, item), (4, "x " + fill("8", "12", "7") + " y")]
    texts = spark.createDataFrame(rows, "doc_id long, text string")
    full = {r["doc_id"]: r["conflicts"] for r in decontaminate.leaks(texts, bench).where("offset in (0, 1) and covered > 12").collect()}
    assert full[1] == 0 and full[3] == 0 and full[4] == 0 and full[2] > decontaminate.CONFLICTS
    assert {r["doc_id"] for r in decontaminate.contaminated(texts, bench).collect()} == {1, 3, 4}
    twice = "one 4 two 4 three 4 four five six seven eight nine"
    bench = spark.createDataFrame([(1, twice)], "item_id long, text string")
    rows = [(1, twice.replace("4", "6")), (2, "one 4 two 5 three 6 four five six seven eight nine")]
    found = decontaminate.contaminated(spark.createDataFrame(rows, "doc_id long, text string"), bench)
    assert {r["doc_id"] for r in found.collect()} == {1}


@pytest.mark.parametrize("most", [0, 1000])
def test_short_and_placeholder_items(spark, most):
    items = [(1, "What is 7 times 8?"), (2, "Rome Paris Oslo Bern Riga Kyiv Bonn Lima Cork"), (3, None), (4, " ?"), (5, "3 4 5 6 7 8 9 10 11 12")]
    texts = [(1, "he asked: what is 7 times 8? nobody knew"), (2, "so Rome Paris Oslo Bern Riga Kyiv Bonn Lima Cork end"), (3, "What is 9 times 8?"), (4, None), (5, "x 3 4 5 6 7 8 9 10 11 12"), (6, "What is 7 times"), (7, "8?"), (8, "What is 7 times 8")]
    bench = spark.createDataFrame(items, "item_id long, text string")
    found = decontaminate.contaminated(spark.createDataFrame(texts, "doc_id long, text string"), bench, most=most)
    assert {r["doc_id"]: r["items"] for r in found.collect()} == {1: [1], 2: [2], 5: [5], 8: [1]}


def labelled(spark, n=300):
    rng = np.random.default_rng(0)
    plain = ["river", "stone", "walks", "under", "green", "light"]
    rows, marks = [], []
    for i in range(n):
        bad = i % 4 == 0
        text = " ".join(rng.choice(plain, 30)) + ("\nyou vile scumbag vile fool" if bad else "\nfine day")
        rows.append((i, text + (" !!! ### $$$" * 5 if i % 3 == 0 else "")))
        marks.append((i, int(i % 3 != 0), int(bad)))
    rows += [(n, None), (n + 1, "")]
    return spark.createDataFrame(rows, "doc_id long, text string"), spark.createDataFrame(marks, "doc_id long, quality int, toxic int"), marks


def test_classifiers(spark, empty):
    docs, labels, marks = labelled(spark)
    for rows, k in ((quality.score_quality(docs, labels).collect(), 1), (toxicity.score_toxicity(docs, labels).collect(), 2)):
        assert len(rows) == 302 and all(0 <= r["score"] <= 1 for r in rows)
        truth = {m[0]: m[k] for m in marks}
        held = [r for r in rows if r["held_out"] and r["doc_id"] in truth]
        assert np.mean([r["predicted"] == truth[r["doc_id"]] for r in held]) > 0.95
    spans = {r["doc_id"]: r["spans"] for r in toxicity.score_toxicity(docs, labels).collect()}
    text = docs.where("doc_id = 4").first()["text"]
    assert {text[s["from"] : s["to"]] for s in spans[4]} & {"vile", "scumbag"}
    assert toxicity.without_toxic(docs, labels).count() < 302
    none = labels.limit(0)
    assert {r["score"] for r in quality.score_quality(docs, none).collect()} == {0.5}
    assert {round(r["score"], 6) for r in toxicity.score_toxicity(docs, none).collect()} == {0.5}
    assert quality.score_quality(empty, none).count() == 0 and toxicity.score_toxicity(empty, labels).count() == 0


def test_ftrl_steps(monkeypatch):
    """The fit against the rule written out weight by weight."""
    monkeypatch.setattr(quality, "EPOCHS", 2)
    texts, label = ["good words here", "bad bad text", "good text", "", "bad here words"], [1, 0, 1, 0, 0]
    got = quality.fit_ftrl(pa.table({"text": texts, "label": pa.array(label)}))
    z, n = collections.defaultdict(float), collections.defaultdict(float)
    bias = 1 << quality.BITS

    def weight(f):
        if abs(z[f]) <= quality.L1:
            return 0.0
        return -(z[f] - np.sign(z[f]) * quality.L1) / ((quality.BETA + np.sqrt(n[f])) / quality.ALPHA + quality.L2)

    for _ in range(2):
        for t, y in zip(texts, label, strict=True):
            idx, _ = quality.features(quality.tokens(pa.array([t])))
            x = {f: c * quality.SCALE / len(idx) for f, c in collections.Counter(idx.tolist()).items()} | {bias: 1.0}
            w = {f: weight(f) for f in x}
            p = 1 / (1 + np.exp(-sum(w[f] * v for f, v in x.items())))
            for f, v in x.items():
                g = (p - y) * v
                z[f] += g - (np.sqrt(n[f] + g * g) - np.sqrt(n[f])) / quality.ALPHA * w[f]
                n[f] += g * g
    assert got["bias"] == pytest.approx(weight(bias))
    assert all(got["weight"][f] == pytest.approx(weight(f), rel=1e-5) for f in z if f != bias)


def test_field_marginals_by_enumeration():
    """Marginals and expected transitions of short chains against all labelings."""
    rng = np.random.default_rng(8)
    line = np.repeat([0, 1, 2, 5], [4, 1, 6, 3])
    odds, trans, opening = rng.normal(0, 2, len(line)), rng.normal(0, 1, (2, 2)), 0.4
    lay = toxicity.Layout(line)
    p, ahead, back = toxicity.marginals(odds, lay, trans, opening)
    want, pairs = np.zeros(len(line)), np.zeros((2, 2))
    for number in np.unique(line):
        at = np.flatnonzero(line == number)
        total, own, moves = 0.0, np.zeros(len(at)), np.zeros((2, 2))
        for y in itertools.product((0, 1), repeat=len(at)):
            steps = list(zip(y, y[1:], strict=False))
            mass = np.exp(opening * y[0] + sum(odds[at] * y) + sum(trans[s] for s in steps))
            total += mass
            own += mass * np.array(y)
            for s in steps:
                moves[s] += mass
        want[at] = own / total
        pairs += moves / total
    assert np.allclose(p, want) and np.allclose(toxicity.pair_marginals(odds, lay, trans, ahead, back), pairs)


def test_bpe_equals_the_library(spark, docs, empty):
    tokenizers = pytest.importorskip("tokenizers")
    path = pytest.importorskip("factor_engine._tokenizer_assets").path("byte_bpe_50k.json")
    lib = tokenizers.Tokenizer.from_file(path)
    with open(path, encoding="utf-8") as f:
        v = bpe.Vocabulary(f.read())
    texts = ["", "aaaa" * 50, "it's we've  'S \n\t x<|endoftext|>y", "ñandú 漢字 😀 ½ 12 !!..", " ", "'''s"] + [t or "" for _, t in TEXTS]
    ids, first = bpe.encode(v, pa.array(texts))
    for k, e in enumerate(lib.encode_batch(texts, add_special_tokens=False)):
        assert ids[first[k] : first[k + 1]].tolist() == e.ids
    assert bpe.decode(v, ids, first) == texts
    back = bpe.decode_documents(bpe.encode_documents(docs, path), path)
    assert collections.Counter(tuple(r) for r in back.collect()) == collections.Counter((i, t or "") for i, t in TEXTS)
    assert bpe.round_trip(empty, path).count() == 0


CLASHES = "kept lines head mark blocks starts alone _row heads own_mark items covered size shard slot low words tree codes place span spans score label rank k1 k2 n_lines_".split()


def test_user_columns_pass_through(spark):
    """Names that operators use inside, a text of two megabytes, repeated ids with other texts, nulls."""
    import corpus_pipeline

    texts = [(1, "a\nb\nc"), (1, "other text\nof one id"), (2, "x\na\nb"), (None, None), (3, ""), (4, "word " * 400_000), (5, "a\nb\nc")]
    rows = [(i, t, len(t or ""), *(f"{c} of {k}" for c in CLASHES)) for k, (i, t) in enumerate(texts)]
    df = spark.createDataFrame(rows, ["doc_id", "text", "n_chars", *CLASHES]).coalesce(2)
    bench = spark.createDataFrame([(1, "no such item in any of these texts at all here")], "item_id long, text string")
    whole = {tuple(r[c] for c in CLASHES): r["doc_id"] for r in df.collect()}
    lines = line_dedup.dedup_lines(df, 2)
    kept = near_dedup.keep_one(df, near_dedup.near_duplicates(df.select("doc_id", "text")))
    marked = decontaminate.mark_documents(df, bench)
    stage = corpus_pipeline.drop_repeated_lines(spark, df, "")
    for got, many in ((lines, 7), (kept, 5), (marked, 7), (stage, 6)):
        assert set(df.columns) <= set(got.columns)
        found = got.collect()
        assert len(found) == many and all(whole[tuple(r[c] for c in CLASHES)] == r["doc_id"] for r in found)
    assert near_dedup.keep_one(df, near_dedup.near_duplicates(df.select("doc_id", "text"))).columns == df.columns


def test_one_of_several_rows_is_always_the_same(spark):
    rows = [(1, "same text", f"c{k}") for k in range(20)] + [(2, f"text {k}", "d") for k in range(20)]
    marks = spark.createDataFrame([(1, 1, 1), (2, 0, 0)], "doc_id long, quality int, toxic int")
    seen = set()
    for parts in (1, 3, 5):
        df = spark.createDataFrame(rows, "doc_id long, text string, extra string").repartition(parts)
        kept = near_dedup.keep_one(df, near_dedup.near_duplicates(df.select("doc_id", "text"))).where("doc_id = 1").collect()
        sample = training.labelled_sample(df, marks, "quality", 4, 9, 10).collect()
        assert len(kept) == 1 and len(sample) == 2
        seen.add((kept[0]["extra"], tuple(sorted((r["label"], r["text"]) for r in sample))))
    assert len(seen) == 1
    assert training.labelled_sample(df, marks, "quality", 4, 9, 10, most_bytes=640).count() == 2
    assert training.labelled_sample(df, marks, "quality", 4, 9, 10, most_bytes=64).count() == 0


def test_word_spans():
    texts = ["a  b c\n", None, "", "x\x0by", "z" * 9000]
    w = words(pa.array(texts))
    got = [w.data[a:b].tobytes().decode() for a, b in zip(w.starts, w.ends, strict=True)]
    assert got == [x for t in texts for x in WORD.findall(t or "")]
    assert len(np.unique(w.hashes())) == len(set(got))


def test_pipeline(spark):
    import corpus_pipeline

    sf = "/root/testdata/sf0.001"
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    seen = docs
    for name, stage in corpus_pipeline.STAGES[:-1]:
        out = corpus_pipeline.materialise(stage(spark, seen, sf), name)
        assert out.columns == docs.columns and 0 < out.count() <= seen.count()
        assert out.select("doc_id").subtract(seen.select("doc_id")).isEmpty()
        seen = out
    rows = corpus_pipeline.run(spark, sf).collect()
    texts = {r["doc_id"]: r["text"] for r in seen.collect()}
    assert {r["doc_id"]: r["decoded_sha256"] for r in rows} == {i: hashlib.sha256(t.encode()).hexdigest() for i, t in texts.items()}


def test_license_templates_share_one_cut_of_the_text(docs):
    """The filter over whole texts cuts a text once, outside the loop over templates."""
    plan = licenses.template_matches(docs, licenses.TEMPLATES, 0.8, 4)._jdf.queryExecution().optimizedPlan().toString()
    first = next(line for line in plan.split("\n") if "Filter (exists(" in line)
    assert "split(" in first.split("lambdafunction(")[0]
