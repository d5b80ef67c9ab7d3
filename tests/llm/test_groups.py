import re
import time

import numpy as np
import pytest
import xxhash
from pyspark.sql import functions as F

from privmargins.llm import linededup, simhash
from privmargins.llm.common import TIDY, materialize, read_table
from privmargins.llm.graph import components


def reach(n, linked):
    root = list(range(n))

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    for i in range(n):
        for j in range(i):
            if linked(i, j):
                a, b = find(i), find(j)
                root[max(a, b)] = min(a, b)
    return [find(i) for i in range(n)]


def slow_fingerprint(text, width=3):
    words = re.findall(r"[^\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m[0].lower(), text))
    if not words:
        return 0
    shingles = [" ".join(words[i : i + width]) for i in range(max(1, len(words) - width + 1))]
    h = [xxhash.xxh64_intdigest(s.encode(), 42) for s in shingles]
    return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))


def test_components(spark):
    rng = np.random.default_rng(4)
    chain = [(i, i + 1) for i in range(100, 160)]
    star = [(999, i) for i in range(300, 420)]
    loose = [(int(a), int(b)) for a, b in rng.integers(500, 800, (150, 2))]
    edges = chain + star + loose + [(7, 7), (5, 5)] + chain[:3]
    got = {r["node"]: r["root"] for r in components(spark.createDataFrame(edges, "a bigint, b bigint")).collect()}
    nodes = sorted({x for e in edges if e[0] != e[1] for x in e})
    at, pairs = {x: i for i, x in enumerate(nodes)}, {(a, b) for a, b in edges} | {(b, a) for a, b in edges}
    want = reach(len(nodes), lambda i, j: (nodes[i], nodes[j]) in pairs)
    assert got == {x: nodes[want[at[x]]] for x in nodes}
    assert components(spark.createDataFrame([], "a bigint, b bigint")).count() == 0


def test_fingerprints_of_odd_texts():
    for text in ("", " \n", "One", "one two", "A b  c\td É", "x y z w " * 50, "\x1c a\x85b c d"):
        assert simhash.fingerprint(simhash.shingle_hashes(text, 3)) == slow_fingerprint(text)


def test_tree_finds_all_links():
    rng = np.random.default_rng(1)
    base = rng.integers(0, 2**63, 60, dtype=np.uint64)
    values = np.unique(np.concatenate([base, *[base ^ (np.uint64(1) << np.uint64(k)) for k in (0, 5, 40)], *[base[:20] ^ np.uint64(m) for m in (3, 48, 7, 15)]]))
    for radius in (0, 1, 2, 3):
        child, top = simhash.forest(values[:, None], radius)
        got = np.arange(len(values))
        got[child] = top
        assert got.tolist() == reach(len(values), lambda i, j, r=radius: (int(values[i]) ^ int(values[j])).bit_count() <= r)


def planted(n=60):
    rng = np.random.default_rng(8)
    values = [int(v) for v in rng.integers(-(2**62), 2**62, n)]
    values += [v ^ m for v in values[:25] for m in (1 << 3, 1 << 63 if v >= 0 else 1 << 60, (1 << 20) | 1)]
    values = [v - 2**64 if v >= 2**63 else v for v in values]
    return sorted(set(values))


def linked_by(spark, values, radius):
    nodes = spark.createDataFrame([(v, v) for v in values], "rep bigint, fp bigint")
    return {r["node"]: r["root"] for r in components(simhash.links(nodes, radius)).collect()}


def test_shards_lose_no_link(spark, monkeypatch):
    values = planted()
    for radius, shard, tree in ((2, 8, 8192), (2, 16, 8), (3, 1024, 2)):
        monkeypatch.setattr(simhash, "SHARD", shard)
        monkeypatch.setattr(simhash, "TREE", tree)  # small ones: shards are dealt anew, and have several trees
        want = reach(len(values), lambda i, j, r=radius: ((values[i] ^ values[j]) % 2**64).bit_count() <= r)
        alone = {v for i, v in enumerate(values) if want.count(want[i]) == 1}
        assert {v: values[want[i]] for i, v in enumerate(values) if v not in alone} == linked_by(spark, values, radius)


def test_trees_compare_few_of_many(spark):
    """100,000 fingerprints with hot clusters, against a search by single and double bit flips."""
    rng = np.random.default_rng(21)
    base = rng.integers(0, 2**64, 90_000, dtype=np.uint64)
    hot = [b ^ np.uint64(1 << int(i)) ^ np.uint64(1 << int(j)) for b in base[:40] for i, j in rng.integers(0, 64, (250, 2))]
    values = np.unique(np.concatenate([base, np.array(hot, np.uint64), base[100:200] ^ np.uint64(5 << 40)]))
    assert len(values) > 98_000
    at = {int(v): k for k, v in enumerate(values)}
    root = list(range(len(values)))

    def find(i):
        while root[i] != i:
            root[i] = root[root[i]]
            i = root[i]
        return i

    flips = [1 << i for i in range(64)]
    pairs = [a ^ b for k, a in enumerate(flips) for b in flips[:k]]
    clusters = set(map(int, hot)) | set(map(int, base[:200])) | {int(b) ^ 5 << 40 for b in base[100:200]}
    for v in clusters:  # random fingerprints are 32 bits apart; only what was planted has neighbours
        for m in flips + pairs:
            if (v ^ m) in at:
                x, y = find(at[v]), find(at[v ^ m])
                root[max(x, y)] = min(x, y)
    want = [find(i) for i in range(len(values))]
    signed = [int(v) for v in values.view(np.int64)]
    got = linked_by(spark, signed, 2)
    name = {s: k for k, s in enumerate(signed)}
    groups = {}
    for i, w in enumerate(want):
        groups.setdefault(w, []).append(i)
    assert {frozenset(g) for g in groups.values() if len(g) > 1} == {frozenset(x) for x in by_root(got, name).values()}
    shard = np.sort(values)[:4096]
    own = simhash.Forest(shard[:, None], (2,))
    own.edges()
    assert own.tree.children and own.tally[0] < len(shard) ** 2 / 2


def by_root(got, name):
    out = {}
    for node, top in got.items():
        out.setdefault(top, []).append(name[node])
    return out


def test_simhash_groups_of_a_table(spark, tiny_dir):
    docs = read_table(spark, tiny_dir, "documents")
    rows = sorted((r["doc_id"], r["text"]) for r in docs.select("doc_id", "text").collect())
    fps = [slow_fingerprint(t) for _, t in rows]
    want = reach(len(rows), lambda i, j: (fps[i] ^ fps[j]).bit_count() <= 2)
    got = {r["doc_id"]: (r["fingerprint"], r["component_id"]) for r in simhash.groups(docs).collect()}
    assert got == {d: (f"{fps[i]:016x}", rows[want[i]][0]) for i, (d, _) in enumerate(rows)}


def test_simhash_edges(spark):
    schema = "doc_id bigint, text string, fp string, component_id string"
    docs = spark.createDataFrame([(5, None, "", ""), (3, "", "", ""), (None, " ", "", ""), (9, "a b c d", "", ""), (9, "a b c d", "", ""), (4, "A B C D", None, None)], schema)
    got = sorted(((r["doc_id"] or -1), r["fingerprint"][:2], r["component_id"]) for r in simhash.groups(docs).collect())
    assert [(g[0], g[2]) for g in got] == [(-1, 3), (3, 3), (4, 4), (5, 3), (9, 4), (9, 4)]
    kept = simhash.keep_first(docs)
    assert kept.columns == docs.columns and sorted((r["doc_id"] or -1) for r in kept.collect()) == [-1, 3, 4]
    assert simhash.groups(docs.limit(0)).count() == 0 and simhash.keep_first(docs.limit(0)).count() == 0


def distance(a, b):
    row = list(range(len(b) + 1))
    for i, x in enumerate(a, 1):
        last, row[0] = row[0], i
        for j, y in enumerate(b, 1):
            last, row[j] = row[j], min(row[j] + 1, row[j - 1] + 1, last + (x != y))
    return row[-1]


def edited(rng, line, n):
    for _ in range(n):
        at, letter = rng.integers(0, len(line)), "abcdé "[rng.integers(0, 6)]
        line = [line[:at] + letter + line[at:], line[:at] + line[at + 1 :], line[:at] + letter + line[at + 1 :]][rng.integers(0, 3)]
    return line


def some_lines():
    rng = np.random.default_rng(12)
    base = ["".join("abcdeé fgh"[k] for k in rng.integers(0, 10, rng.integers(20, 60))) for _ in range(40)]
    lines = base + [edited(rng, line, int(n)) for line in base for n in rng.integers(0, 5, 6)]
    lines += [line[:n] for line in base[:20] for n in (3, 9, 10, 12, 19, 20)] + [line[:n] + "x" for line in base[:20] for n in (9, 11, 18, 19)]
    return sorted({line for line in lines if line.strip()})


def close(a, b, edits=linededup.EDITS):
    """The distance of two lines that are near, else None."""
    most = linededup.radius(min(len(a), len(b)), edits)
    return d if abs(len(a) - len(b)) <= most and (d := distance(a, b)) <= most else None


def test_bit_parallel_distance(spark):
    rng = np.random.default_rng(2)
    lines = some_lines()
    pairs = [(lines[i], edited(rng, lines[i], int(n))) for i in range(0, len(lines), 2) for n in rng.integers(0, 5, 2)]
    pairs += [("", ""), ("", "a"), ("ab", ""), ("abc", "abcd"), ("x" * 90, "x" * 88)]
    for edits in (1, 2, 3):
        frame = linededup.with_distance(spark.createDataFrame(pairs, "a string, b string"), "a", "b", edits)
        for r in frame.collect():
            assert r["distance"] == min(distance(r["a"], r["b"]), edits + 1), (r, edits)


def joined(spark, lines, edits=linededup.EDITS):
    docs = spark.createDataFrame([(i, line) for i, line in enumerate(lines)] + [(10_000, lines[0]), (10_001, "short")], "doc_id bigint, text string")
    name = {r["h1"]: r["line"] for r in linededup.lines_of(docs).collect()}
    return [(*sorted((name[r["a"]], name[r["b"]])), r["distance"]) for r in linededup.near_links(docs, edits).collect()]


def test_edit_join_loses_no_link(spark):
    lines = some_lines()
    for edits in (1, 2, 3):
        got = joined(spark, lines, edits)
        want = {(*sorted((a, b)), d) for k, a in enumerate(lines) for b in lines[:k] if (d := close(a, b, edits)) is not None}
        assert set(got) == want and len(got) == len(want) > 10


def classes_of(lines, pairs):
    at, linked = {line: i for i, line in enumerate(lines)}, {frozenset(p[:2]) for p in pairs}
    assert all(x in at for p in pairs for x in p[:2])
    return reach(len(lines), lambda i, j: frozenset((lines[i], lines[j])) in linked)


def test_large_keys_are_dealt_out_and_lose_no_class(spark, monkeypatch):
    lines = some_lines()
    want = {(*sorted((a, b)), d) for k, a in enumerate(lines) for b in lines[:k] if (d := close(a, b)) is not None}
    monkeypatch.setattr(linededup, "PART", 2)
    got = joined(spark, lines)
    assert set(got) <= want and len(got) == len(set(got)) and classes_of(lines, got) == classes_of(lines, list(want))
    assert set(got) == want


def test_large_keys_give_every_link_of_lines_one_letter_apart(spark, monkeypatch):
    lines = [f"the same long line but for {a}{b} in its middle" for a in "abcd" for b in "wxyz"]
    monkeypatch.setattr(linededup, "PART", 4)
    got = joined(spark, lines)
    assert len(got) == len(set(got)) == 16 * 15 // 2 and sum(d == 1 for _, _, d in got) == 16 * 6 // 2
    docs = spark.createDataFrame([(k, line) for k, line in enumerate(lines)], "doc_id bigint, text string")
    assert {r["n_links"] for r in linededup.drop_lines(docs, stats=True).collect()} == {15}


def test_many_numbered_lines(spark):
    lines = [f"this is entry number {k:05d} of a long list" for k in range(5000)]
    docs = spark.createDataFrame([(k, line) for k, line in enumerate(lines)] + [(9000, "this is entry number xyzzy of a long list")], "doc_id bigint, text string")
    got = linededup.drop_lines(docs, stats=True).collect()
    assert sorted(r["doc_id"] for r in got if r["text"]) == [0, 9000]
    # every pair of near lines counts: two digits replaced, or one left out and one added
    names = [line[21:26] for line in lines] + ["xyzzy"]
    shared = {}
    for k, name in enumerate(names):
        for p in range(5):
            shared.setdefault((None, name[:p] + name[p + 1 :]), set()).add(k)
            for q in range(p):
                shared.setdefault((q, p, name[:q] + name[q + 1 : p] + name[p + 1 :]), set()).add(k)
    near = {(a, b) for same in shared.values() for a in same for b in same if a != b}
    assert sum(r["n_links"] for r in got) == len(near)


def shuffle_files(spark):
    files = spark._jvm.org.apache.spark.SparkEnv.get().blockManager().diskBlockManager().getAllFiles()
    return {f for f in (files.apply(i).getName() for i in range(files.size())) if f.startswith("shuffle_")}


def test_steps_leave_no_shuffle_files(spark):
    counts = spark.range(10_000).groupBy((F.col("id") % 100).alias("k")).count()
    both = counts.join(spark.range(50).withColumnRenamed("id", "k").hint("merge"), "k")
    before = shuffle_files(spark)
    written = materialize(both, "tidy")
    for _ in range(50):  # they are deleted in the background
        if left := shuffle_files(spark) - before:
            time.sleep(0.1)
    assert not left and spark.conf.get(TIDY) == "false" and written.count() == 50


def test_many_live_keys_are_joined_without_their_lines(spark, monkeypatch):
    lines = some_lines()
    want = sorted(joined(spark, lines))
    monkeypatch.setattr(linededup, "BROADCAST_KEYS", 0)
    assert sorted(joined(spark, lines)) == want
    docs = spark.createDataFrame([(i, line) for i, line in enumerate(lines)], "doc_id bigint, text string")
    plans = []
    monkeypatch.setattr(linededup, "materialize", lambda df, tag: plans.append((tag, df._jdf.queryExecution().optimizedPlan().toString())) or materialize(df, tag))
    linededup.near_links(docs)
    hits = [plan for tag, plan in plans if tag == "livehits"]
    assert len(hits) == 1 and hits[0].splitlines()[0].startswith("Aggregate [id") and "first(line" not in hits[0]


def test_very_long_lines(spark):
    line = "ab cd é " * 25_000
    docs = spark.createDataFrame([(1, line), (2, line[:100] + "x" + line[100:]), (3, line[:-1]), (4, line[5:]), (5, line)], "doc_id bigint, text string")
    assert sorted(r["doc_id"] for r in linededup.drop_lines(docs).collect() if r["text"]) == [1, 4]


def test_drop_lines_by_brute_force(spark, tiny_dir):
    docs = read_table(spark, tiny_dir, "documents").orderBy("doc_id").limit(60)
    rows = sorted((r["doc_id"], r["text"]) for r in docs.collect())
    lines = [(d, p, x) for d, t in rows for p, x in enumerate(t.split("\n")) if x]
    same = lambda a, b: a == b or ((a[:3] == b[:3] or a[-3:] == b[-3:]) and close(a, b) is not None)
    want = reach(len(lines), lambda i, j: same(lines[i][2], lines[j][2]))
    gone = {lines[i][:2] for i in range(len(lines)) if want[i] != i}
    got = {r["doc_id"]: (r["text"], r["n_dropped"]) for r in linededup.drop_lines(docs, stats=True).collect()}
    for d, t in rows:
        kept = [x for p, x in enumerate(t.split("\n")) if (d, p) not in gone]
        assert got[d] == ("\n".join(kept), len(t.split("\n")) - len(kept))
    assert gone


def test_drop_lines_edges(spark):
    long = "a line that is long enough to count"
    schema = "doc_id bigint, text string, rid string, places string, n_chars bigint"
    rows = [(1, f"{long}\nx\n{long}!", "r", "p", 0), (2, None, None, None, None), (2, f"{long}", "r", "p", 9), (2, f"{long}", "r", "p", 9), (None, f"{long}\n{long[1:]}\n", "r", "p", 1), (3, "", "", "", 0), (0, "x\nx", "", "", 3)]
    docs = spark.createDataFrame(rows, schema)
    out = linededup.drop_lines(docs)
    assert out.columns == docs.columns
    got = sorted(((r["doc_id"] if r["doc_id"] is not None else 99), r["text"], r["n_chars"]) if r["text"] is not None else (2, "-", 0) for r in out.collect())
    assert got == [(0, "x", 1), (1, long, len(long)), (2, "", 0), (2, "", 0), (2, "-", 0), (3, "", 0), (99, "", 0)]
    assert linededup.drop_lines(docs.limit(0)).count() == 0


def test_near_groups_of_a_table(spark):
    docs = read_table(spark, "/root/testdata/sf0.01", "documents")
    rows = sorted((r["doc_id"], r["text"]) for r in docs.select("doc_id", "text").collect())

    def shingles(text):
        w = text.lower().split()
        return frozenset(tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4)))

    sets = [shingles(t) for _, t in rows]
    share = lambda i, j: len(sets[i] & sets[j]) / len(sets[i] | sets[j])
    got = {r["doc_id"]: r["component_id"] for r in simhash.near_groups(docs).collect()}
    group = [got[d] for d, _ in rows]
    near = [(i, j) for i in range(len(rows)) for j in range(i) if sets[i] & sets[j] and share(i, j) >= 0.8]
    assert sum(group[i] == group[j] for i, j in near) / len(near) > 0.95 and near
    assert all(group[i] == group[j] for i, j in near if sets[i] == sets[j])
    # nothing is grouped that has no near copy: estimates are only trusted where they are sure
    loose = reach(len(rows), lambda i, j: bool(sets[i] & sets[j]) and share(i, j) >= 0.78)
    assert all(group[i] == rows[i][0] for i in range(len(rows)) if loose.count(loose[i]) == 1)


def word_sets(texts):
    words = [t.split() for t in texts]
    return [frozenset(tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))) for w in words]


def variants(rng, n, edits):
    """Texts that differ in short words only, so that they meet in every shard."""
    short = [a + b for a in "abcdefgh" for b in "klmnop"]
    base = [w for k in range(60) for w in (f"longword{k:03d}", *rng.choice(short, 2))]
    out = []
    for _ in range(n):
        words = list(base)
        for p in rng.choice(60, edits, replace=False):
            words[3 * p + 1 + rng.integers(2)] = str(rng.choice(short))
        out.append(" ".join(words))
    return out


@pytest.mark.parametrize("grams", [1 << 20, 500])  # small trees: a family has several
def test_every_pair_of_a_family_is_decided(spark, monkeypatch, grams):
    """Many pairs are just below the similarity and some above: one that is refused hides no other."""
    monkeypatch.setattr(simhash, "GRAMS", grams)
    rng = np.random.default_rng(3)
    texts = [t for edits in (2, 2, 3, 3) for t in variants(rng, 25, edits)]
    sets = word_sets(texts)
    want = reach(len(texts), lambda i, j: len(sets[i] & sets[j]) / len(sets[i] | sets[j]) >= 0.8)
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id bigint, text string")
    got = {r["doc_id"]: r["component_id"] for r in simhash.near_groups(docs).collect()}
    assert [got[i] for i in range(len(texts))] == want and 8 < len(set(want)) < 90


def test_shingle_index_finds_all_links():
    rng = np.random.default_rng(6)
    base = [np.unique(rng.integers(0, 2**63, n, dtype=np.uint64)) for n in (1, 2, 5, 9, 10, 40, 41, 200)]
    sets = [np.zeros(0, np.uint64)]
    for s in base:
        for drop in (0, 0, 1, 1, len(s) // 5, len(s) // 8, len(s) // 4):
            sets.append(np.unique(np.concatenate([rng.choice(s, len(s) - drop, replace=False), rng.integers(0, 2**63, rng.integers(0, 2), dtype=np.uint64)])))
    alike = lambda a, b: len(a) and len(np.intersect1d(a, b)) / len(np.union1d(a, b)) >= 0.8
    own = simhash.Copies(sets, 0.8)
    pairs = {frozenset(p) for p in own.edges()}
    assert all(alike(*(sets[i] for i in p)) for p in pairs)
    want = reach(len(sets), lambda i, j: alike(sets[i], sets[j]))
    assert want == reach(len(sets), lambda i, j: frozenset((i, j)) in pairs) == own.top.tolist()
    asked = [np.concatenate([s, np.array([7], np.uint64)]) for s in sets] + sets
    got = own.attached(asked)
    assert {(x, want[y]) for x, y in got} == {(x, want[y]) for x, a in enumerate(asked) for y, b in enumerate(sets) if alike(a, b)}
    assert len({(x, want[y]) for x, y in got}) == len(got)


def test_wide_tree_finds_all_links():
    rng = np.random.default_rng(5)
    base = rng.integers(0, 2**63, (40, simhash.SIGN_WORDS), dtype=np.uint64)
    flips = np.zeros_like(base)
    flips[:, 0] = rng.integers(0, 2**20, 40, dtype=np.uint64)
    values = np.concatenate([base, base ^ flips, base ^ (flips >> np.uint64(7)), base])
    for radius in (0, 6, 12):
        child, top = simhash.forest(values, radius)
        got = np.arange(len(values))
        got[child] = top
        want = reach(len(values), lambda i, j, r=radius: int(np.bitwise_count(values[i] ^ values[j]).sum()) <= r)
        assert got.tolist() == want


def test_short_lines_take_part(spark):
    rows = [(1, "a short one\nA.\nabc\n\n-"), (2, "a short one\nA.\nabd\n\n"), (3, "a short ones\nabc\na shxrt xne\n-")]
    got = {r["doc_id"]: r["text"] for r in linededup.drop_lines(spark.createDataFrame(rows, "doc_id bigint, text string")).collect()}
    assert got == {1: "a short one\nA.\nabc\n\n-", 2: "abd\n\n", 3: "a shxrt xne"}


def test_classes_and_links_are_returned(spark):
    line = "a line that is long enough to count"
    rows = [(1, line), (2, f"{line}!\nsomething else altogether"), (3, line[1:]), (4, None)]
    got = {r["doc_id"]: (r["class_ids"], r["n_links"]) for r in linededup.drop_lines(spark.createDataFrame(rows, "doc_id bigint, text string"), stats=True).collect()}
    assert got[1] == got[2] == got[3] and got[1][0] and got[1][1] == 2 and got[4] == ("", 0)
