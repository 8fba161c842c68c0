"""Exact, Jaccard, substring and line deduplication against brute force."""

import hashlib
import random
import re
from collections import defaultdict

import numpy as np
import pytest
from pyspark.sql import functions as F

from uniqwin.llm import components, exact_dedup, groups, jaccard_join, line_dedup, repeats, rolling, substring_dedup, suffix_dedup

DOCS = "doc_id long, text string"
BLANK = r"[\x20\x09-\x0D]+"


def corpus(seed, n=60):
    """Texts with copies, near copies, shared passages, repeats inside of a text, and odd ones."""
    rng = random.Random(seed)
    word = lambda: "".join(rng.choice("abcdeé") for _ in range(rng.randint(1, 6)))
    passage = [word() for _ in range(30)]
    texts = []
    for i in range(n):
        words = [word() for _ in range(rng.randint(0, 80))]
        if i % 4 == 1:
            words[3:3] = passage[rng.randint(0, 8) :]
        if i % 6 == 2 and texts:
            words = rng.choice(texts).split(" ")
            for _ in range(rng.randint(0, 3)):
                if words:
                    words[rng.randrange(len(words))] = word()
        if i % 11 == 5:
            words = words + words
        texts.append(" ".join(words))
    return [*texts, "", "one", "two words", "x" * 3000, "ab" * 900, "\n\t ", texts[3], texts[3], texts[3].upper(), " ".join(passage)]


@pytest.fixture(scope="module", params=[1, 2])
def texts(request):
    return corpus(request.param)


def frame(spark, texts):
    rows = [(i, t) for i, t in enumerate(texts)] + [(len(texts), None)]
    random.Random(0).shuffle(rows)
    return spark.createDataFrame(rows, DOCS).repartition(5).withColumn("n", F.lit("clash")).withColumn("component", F.lit(1))


def find(parent, a):
    while parent[a] != a:
        a = parent[a]
    return a


def twins(n=1024):
    """Two strings of a and b that collide under every polynomial hash modulo a power of two."""
    one = "a"
    while len(one) < n:
        one += one.translate(str.maketrans("ab", "ba"))
    return one, one.translate(str.maketrans("ab", "ba"))


def test_twins_have_different_hashes(spark):
    one, other = twins()
    buf = np.frombuffer((one + other).encode(), dtype=np.uint8)
    starts, stops = np.array([0, 1024]), np.array([1024, 2048])
    for which in (0, 1):
        for h in (rolling.byte_prefix(buf, which).of(starts, stops), rolling.names(buf, starts, stops, which)):
            assert h[0] != h[1]
    docs = spark.createDataFrame([(1, f"{one} is here now"), (2, f"{other} is here now"), (3, " ".join([one] * 13)), (4, " ".join([other] * 13))], DOCS)
    assert {r["doc_id"]: r["component_id"] for r in jaccard_join.jaccard_components(docs).collect()} == {i: i for i in range(1, 5)}
    assert {r["n_removed"] for r in substring_dedup.drop_passages(docs).collect()} == {0}
    lines = line_dedup.Lines(np.frombuffer(f"{one}\n{other}".encode(), dtype=np.uint8), np.array([0, 2049]))
    assert lines.ids[0] != lines.ids[1]
    want = brute_bytes([r["text"] for r in docs.orderBy("doc_id").collect()], 40)
    assert [tuple(r)[1:] for r in suffix_dedup.drop_repeats(docs, 40, 10).orderBy("doc_id").collect()] == want


def test_prime_arithmetic():
    rng = random.Random(1)
    pairs = [(rng.randrange(rolling.PRIME), rng.randrange(rolling.PRIME)) for _ in range(500)] + [(rolling.PRIME - 1, rolling.PRIME - 1), (0, 5)]
    a, b = (np.array(x, dtype=np.uint64) for x in zip(*pairs))
    assert rolling.times(a, b).tolist() == [x * y % rolling.PRIME for x, y in pairs]


# ---- exact ----


def test_exact_groups(spark, texts):
    rows = {r["doc_id"]: r for r in exact_dedup.exact_groups(frame(spark, texts)).collect()}
    own = [*texts, ""]
    norm = [re.sub(r"[\x20\x09-\x0D]", "", t) for t in own]
    for i, t in enumerate(own):
        same = [j for j in range(len(own)) if norm[j] == norm[i]]
        keep = min(same, key=lambda j: (-len(own[j]), j))
        assert (rows[i]["keep_id"], rows[i]["group_size"], rows[i]["kept"]) == (keep, len(same), i == keep)
        assert rows[i]["text_sha256"] == hashlib.sha256(norm[i].encode()).hexdigest()
    kept = exact_dedup.drop_exact(frame(spark, texts))
    assert sorted(r["doc_id"] for r in kept.collect()) == sorted(i for i in rows if rows[i]["kept"])
    assert kept.columns == ["doc_id", "text", "n", "component"]


def test_repeated_rows_keep_one(spark):
    docs = spark.createDataFrame([(1, "a b"), (1, "a b"), (2, "ab"), (3, "c"), (3, "c"), (None, None), (4, "d")], DOCS)
    rows = exact_dedup.exact_groups(docs).collect()
    assert len(rows) == 7 and sum(r["kept"] for r in rows) == 4
    assert sorted((r["doc_id"] if r["doc_id"] is not None else -1) for r in exact_dedup.drop_exact(docs).collect()) == [-1, 1, 3, 4]
    assert exact_dedup.exact_groups(docs.limit(0)).count() == 0


def test_groups_cut_over_partitions(spark):
    rng = random.Random(3)
    texts = [("same " * 30 + " " * rng.randint(0, 3)) if rng.random() < 0.6 else f"other {rng.randrange(40)}" for _ in range(1500)]
    docs = spark.createDataFrame(list(enumerate(texts)), DOCS)
    before = spark.conf.get("spark.sql.shuffle.partitions")
    spark.conf.set("spark.sql.adaptive.coalescePartitions.enabled", "false")
    spark.conf.set("spark.sql.shuffle.partitions", "40")
    try:
        sorted_ = exact_dedup.content_sorted(docs).select((F.shiftright("run", 40)).alias("part"), "run").distinct().collect()
        rows = exact_dedup.exact_groups(docs).collect()
    finally:
        spark.conf.set("spark.sql.shuffle.partitions", before)
        spark.conf.unset("spark.sql.adaptive.coalescePartitions.enabled")
    norm = [t.replace(" ", "") for t in texts]
    assert len({r["run"] for r in sorted_}) > len(set(norm)) + 10  # the large group is many runs
    for r in rows:
        same = [j for j in range(len(texts)) if norm[j] == norm[r["doc_id"]]]
        assert (r["keep_id"], r["group_size"]) == (min(same, key=lambda j: (-len(texts[j]), j)), len(same))


def test_columns_of_clashing_names_stay(spark):
    docs = spark.createDataFrame([(1, "a b", 7, "x", 1, 2), (2, "ab", 8, "y", 3, 4), (None, "c\nc", 9, "z", 5, 6)], "doc_id long, text string, _sha int, _gone string, _row int, _id int")
    assert sorted(map(tuple, exact_dedup.drop_exact(docs).collect()), key=str) == sorted([(1, "a b", 7, "x", 1, 2), (None, "c\nc", 9, "z", 5, 6)], key=str)
    assert len(jaccard_join.drop_linked(docs).collect()) == 3
    lines = {r["_sha"]: tuple(r) for r in line_dedup.drop_lines(docs).collect()}
    assert lines == {7: (1, "a b", 7, "x", 1, 2), 8: (2, "ab", 8, "y", 3, 4), 9: (None, "c", 9, "z", 5, 6)}


# ---- Jaccard join ----


def shingle_set(text, k):
    words = [w for w in re.split(BLANK, "".join(c.lower() if "A" <= c <= "Z" else c for c in text)) if w]
    if len(words) >= k:
        return frozenset(tuple(words[i : i + k]) for i in range(len(words) - k + 1))
    return frozenset([tuple(words)]) if words else frozenset()


@pytest.mark.parametrize(("k", "percent"), [(3, 90), (5, 80), (1, 50)])
def test_jaccard_components(spark, texts, k, percent):
    own = [*texts, ""]
    sets = [shingle_set(t, k) for t in own]
    parent = list(range(len(own)))
    for i, x in enumerate(sets):
        for j in range(i):
            if x and sets[j] and 100 * len(x & sets[j]) >= percent * len(x | sets[j]):
                a, b = find(parent, i), find(parent, j)
                parent[max(a, b)] = min(a, b)
    rows = {r["doc_id"]: r for r in jaccard_join.jaccard_components(frame(spark, texts), k, percent).collect()}
    assert {i: (r["n_shingles"], r["component_id"]) for i, r in rows.items()} == {i: (len(sets[i]), find(parent, i)) for i in range(len(own))}
    kept = jaccard_join.drop_linked(frame(spark, texts), k, percent)
    assert sorted(r["doc_id"] for r in kept.collect()) == sorted({r["component_id"] for r in rows.values()})


def test_rows_without_or_with_one_doc_id(spark):
    words = [f"w{i}" for i in range(200)]
    near, other, third = " ".join(words), " ".join(words[:-1]), " ".join(words[:-2])
    clean = [" ".join(f"{c}{i}" for i in range(50)) for c in "xyz"]
    rows = [(None, clean[0], 0), (None, clean[1], 1), (5, near, 2), (5, other, 3), (None, third, 4), (6, clean[2], 5), (None, "", 6), (None, None, 7), (8, "", 8)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, tag int")
    kept = jaccard_join.drop_linked(docs, 5, 80)
    assert kept.columns == docs.columns
    tags = sorted(r["tag"] for r in kept.collect())
    assert len(set(tags) & {2, 3}) == 1 and [t for t in tags if t not in (2, 3)] == [0, 1, 5, 6, 7, 8]
    lone = spark.createDataFrame([(None, near, 0), (None, other, 1), (9, clean[0], 2)], "doc_id long, text string, tag int")
    assert len({r["tag"] for r in jaccard_join.drop_linked(lone, 5, 80).collect()} & {0, 1}) == 1


def test_links_by_matrix(monkeypatch):
    rng = np.random.default_rng(3)
    monkeypatch.setattr(groups, "COLUMNS", 7)
    monkeypatch.setattr(groups, "SUBGROUP", 4)
    base = rng.choice(60, 30, replace=False)
    sets = [np.unique(np.where(rng.random(30) < 0.1, rng.integers(0, 60, 30), base)).astype(np.uint64) for _ in range(40)]
    i, j = groups.links(sets, np.zeros(40, dtype=int), 80)
    want = {(a, b) for b in range(40) for a in range(b) if 100 * len(np.intersect1d(sets[a], sets[b])) >= 80 * len(np.union1d(sets[a], sets[b]))}
    assert set(zip(i.tolist(), j.tolist())) == want
    side = np.arange(40) % 2
    i, j = groups.links(sets, side, 80)
    assert set(zip(i.tolist(), j.tolist())) == {(a, b) for a, b in want if side[a] != side[b]}


@pytest.mark.parametrize("few", [0, 16])
def test_large_groups_are_cut_into_blocks(spark, monkeypatch, few):
    monkeypatch.setattr(groups, "BLOCK_SETS", 5)
    monkeypatch.setattr(groups, "FEW_BLOCKS", few)
    rng = random.Random(8)
    base = [f"w{i}" for i in range(60)]
    texts = []
    for i in range(40):
        words = base[:]
        words[rng.randrange(60)] = f"x{i}"
        texts.append(" ".join(words))
    docs = spark.createDataFrame(list(enumerate(texts)), DOCS)
    rows = jaccard_join.jaccard_components(docs, 1, 90).collect()
    assert {r["component_id"] for r in rows} == {0}


def test_dealing_finds_pairs_at_the_threshold():
    rng = np.random.default_rng(1)
    missed = 0
    for size in (12, 45, 200):
        bounds = jaccard_join.size_classes(90, size)
        parts, repeats, least = jaccard_join.dealing(90, len(bounds) - 1)
        kind = int(np.searchsorted(bounds, size, side="right") - 1)
        for _ in range(200):
            differ = 2 * (size * 2 // 19 // 2)
            tokens = rng.integers(0, 1 << 63, size + differ // 2, dtype=np.int64).astype(np.uint64)
            x, y = tokens[: size], np.concatenate([tokens[: size - differ // 2], tokens[size:]])
            found = False
            for again in range(int(repeats[kind])):
                cells = []
                for s in (x, y):
                    dealt = rolling.mix(s ^ np.uint64(again)) if again else s
                    place = ((dealt >> np.uint64(32)) * np.uint64(parts[kind])) >> np.uint64(32)
                    cells.append({int(p): frozenset(s[place == p].tolist()) for p in np.unique(place) if (place == p).sum() >= least[kind]})
                found |= any(cells[1].get(p) == c for p, c in cells[0].items())
            missed += not found
    assert missed == 0


# ---- repeated strings ----


def brute_bytes(texts, length):
    count = defaultdict(int)
    raw = [t.encode() for t in texts]
    for b in raw:
        for i in range(len(b) - length + 1):
            count[b[i : i + length]] += 1
    out = []
    for b in raw:
        mark = bytearray(len(b))
        for i in range(len(b) - length + 1):
            if count[b[i : i + length]] > 1:
                mark[i : i + length] = b"\1" * length
        kept = bytes(x for x, m in zip(b, mark) if not m)
        runs = sum(1 for i in range(len(mark)) if mark[i] and (i == 0 or not mark[i - 1]))
        out.append((len(b), sum(mark), runs, hashlib.sha256(kept).hexdigest()))
    return out


def test_order_and_extension_agree(texts, monkeypatch):
    raw = [t.encode() for t in texts if len(t) >= 40]
    buf = np.frombuffer(b"".join(raw), dtype=np.uint8)
    r = repeats.reaches(repeats.byte_units(buf, np.append(0, np.cumsum([len(t) for t in raw]))), 40, 10)
    parts = [buf[a : b + 40].tobytes() for a, b in zip(r.first, r.last)]
    arrays = parts, r.place, rolling.signed(r.seed), np.zeros(len(parts), dtype=np.int64)
    compare = suffix_dedup._compare(40, 10)
    found = []
    for limit in (1 << 40, 0):
        monkeypatch.setattr(suffix_dedup, "ORDERED", limit)
        found.append(sorted(zip(*(x.tolist() for x in compare(*arrays)))))
    assert found[0] == found[1] and found[0]


@pytest.mark.parametrize(("length", "trigger", "group"), [(40, 10, 1024), (400, 100, 1024), (20, 20, 1024), (40, 10, 2)])
def test_repeated_bytes(spark, texts, length, trigger, group, monkeypatch):
    monkeypatch.setattr(repeats, "GROUP", group)
    rows = {r["doc_id"]: tuple(r)[1:] for r in suffix_dedup.drop_repeats(frame(spark, texts), length, trigger).select("doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256").collect()}
    assert rows == dict(enumerate(brute_bytes([*texts, ""], length)))


def test_repeated_rows_are_each_others_copies(spark):
    text = "".join(chr(97 + i % 26) + str(i) for i in range(300))
    docs = spark.createDataFrame([(1, text), (1, text), (2, "short")], DOCS)
    rows = suffix_dedup.drop_repeats(docs).collect()
    assert sorted((r["doc_id"], r["n_removed"]) for r in rows) == [(1, len(text)), (1, len(text)), (2, 0)]
    assert suffix_dedup.drop_repeats(docs.limit(0)).count() == 0


def test_suffix_order_is_the_order_of_sorting():
    rng = random.Random(4)
    for length in (3, 8, 20, 41):
        texts = [bytes(rng.choice(b"ab\xff\0") for _ in range(rng.randint(0, 90))) * rng.randint(1, 2) for _ in range(20)]
        owner, at, rank = suffix_dedup.suffix_order(texts, length)
        strings = [texts[o][a : a + length] for o, a in zip(owner, at)]
        assert len(strings) == sum(max(0, len(t) - length + 1) for t in texts)
        place = {s: i for i, s in enumerate(sorted(set(strings)))}
        assert rank.tolist() == [place[s] for s in strings]


def test_null_ids_of_repeats(spark):
    text = " ".join(f"w{i % 90}" for i in range(120))
    docs = spark.createDataFrame([(None, text), (None, text + " more"), (7, text), (3, None)], DOCS)
    assert sorted((str(r["doc_id"]), r["n_removed"]) for r in suffix_dedup.drop_repeats(docs).collect()) == sorted([("None", len(text)), ("None", len(text)), ("7", len(text)), ("3", 0)])
    assert sorted((str(r["doc_id"]), r["n_removed"]) for r in substring_dedup.drop_passages(docs).collect()) == sorted([("None", 120), ("None", 120), ("7", 0), ("3", 0)])


@pytest.mark.parametrize(("length", "seed", "group"), [(13, 5, 1024), (4, 2, 1024), (5, 5, 1024), (4, 2, 2)])
def test_repeated_passages(spark, texts, length, seed, group, monkeypatch):
    monkeypatch.setattr(repeats, "GROUP", group)
    own = [re.findall(r"[^\x20\x09-\x0D]+", t) for t in [*texts, ""]]
    first = {}
    for i, words in enumerate(own):
        for j in range(len(words) - length + 1):
            first.setdefault(tuple(words[j : j + length]), i)
    rows = {r["doc_id"]: r for r in substring_dedup.drop_passages(frame(spark, texts), length, seed).collect()}
    for i, words in enumerate(own):
        mark = [False] * len(words)
        for j in range(len(words) - length + 1):
            if first[tuple(words[j : j + length])] < i:
                mark[j : j + length] = [True] * length
        kept = " ".join(w for w, m in zip(words, mark) if not m)
        assert (rows[i]["n_words"], rows[i]["n_removed"], rows[i]["kept_sha256"]) == (len(words), sum(mark), hashlib.sha256(kept.encode()).hexdigest())


def test_prefix_free_order_is_the_suffix_array():
    rng = random.Random(2)
    for _ in range(60):
        text = bytes(rng.choice(b"ab") for _ in range(rng.randint(0, 50))) * rng.randint(1, 3)
        assert suffix_dedup.order(text, 3, 3) == sorted(range(len(text)), key=lambda i: text[i:])


def test_equal_windows_choose_the_same_seed():
    rng = random.Random(6)
    text = "".join(rng.choice("ab") for _ in range(200))
    text = text + "zzz" + text[40:120] + "aaaaaaaaaaaaaaaaaaaaaaaaaaaaaaaaaaaa"
    buf = np.frombuffer(text.encode(), dtype=np.uint8)
    r = repeats.reaches(repeats.byte_units(buf, np.array([0, len(buf)])), 20, 6)
    seen = {}
    for first, last, seed in zip(r.first, r.last, r.seed):
        for i in range(first, last + 1):
            assert seen.setdefault(text[i : i + 20], seed) == seed
    assert sum(r.last - r.first + 1) == len(text) - 19


# ---- lines ----


def test_fuzzy_lines(spark):
    rng = random.Random(9)
    word = lambda: "".join(rng.choice("abcdefghij") for _ in range(rng.randint(2, 8)))
    lines = [" ".join(word() for _ in range(rng.randint(1, 40))) for _ in range(60)]
    texts = []
    for i in range(40):
        own = [rng.choice(lines) for _ in range(rng.randint(0, 4))]
        for j in range(len(own)):
            if rng.random() < 0.5 and len(own[j]) > 60:
                at = rng.randrange(len(own[j]))
                own[j] = own[j][:at] + "é" + own[j][at + 1 :]
        texts.append("\n".join([*own, "", " \t", "end of " + "page"]))
    texts += ["", None, "\n\n", "end of page\n"]
    docs = spark.createDataFrame(list(enumerate(texts)), DOCS).repartition(4).withColumn("line", F.lit(0))
    low = lambda s: "".join(c.lower() if "A" <= c <= "Z" else c for c in s)
    cells = [(i, j, low(l)) for i, t in enumerate(texts) for j, l in enumerate((t or "").split("\n")) if l.strip(" \t\n\r\x0b\x0c")]
    distinct = sorted({l for *_, l in cells})
    sets = [frozenset(l[i : i + 7] for i in range(max(1, len(l) - 6))) for l in distinct]
    parent = list(range(len(distinct)))
    for a in range(len(sets)):
        for b in range(a):
            if 100 * len(sets[a] & sets[b]) >= 80 * len(sets[a] | sets[b]):
                x, y = find(parent, a), find(parent, b)
                parent[max(x, y)] = min(x, y)
    place = {l: find(parent, k) for k, l in enumerate(distinct)}
    first, gone = {}, set()
    for i, j, l in sorted(cells):
        if first.setdefault(place[l], (i, j)) != (i, j):
            gone.add((i, j))
    got = {(r["doc_id"], r["number"]) for r in line_dedup.line_groups(docs).filter("NOT stays").collect()}
    assert got <= gone and len(gone - got) <= 0.01 * len(gone)
    left = {r["doc_id"]: r["text"] for r in line_dedup.drop_lines(docs).collect()}
    for i, t in enumerate(texts):
        assert left[i] == (None if t is None else "\n".join(l for j, l in enumerate(t.split("\n")) if (i, j) not in got))
    assert line_dedup.line_groups(docs.limit(0)).count() == 0


def test_wanted_lines_are_read_without_moving_texts(spark, monkeypatch):
    rng = random.Random(31)
    texts = ["\n".join(f"Line {rng.randint(0, 400)} of some pages" for _ in range(rng.randint(0, 6))) for _ in range(300)]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").repartition(5)
    seen = line_dedup.occurrences(docs)
    wanted = seen.filter("line % 3 = 0").groupBy("line").agg(F.min("doc_id").alias("doc_id"))
    by_line = {r["line"]: texts[r["doc_id"]].split("\n")[r["number"]].lower() for r in seen.collect()}
    want = {k: v for k, v in by_line.items() if k % 3 == 0}
    for most in (1 << 25, 8):  # a table with room, and one so full that it holds back nothing
        monkeypatch.setattr(line_dedup, "MOST_MARKS", most)
        found = line_dedup.line_texts(docs, wanted)
        got = {r["line"]: r["content"].decode() for r in found.collect()}
        assert want.items() <= got.items() <= by_line.items()
        assert len(got) <= 1.1 * len(want) or most == 8
        plan = found._jdf.queryExecution().executedPlan().toString()
        assert "Join" not in plan and "hashpartitioning(doc_id" not in plan


def test_bands_are_exchanged_in_shares(spark, monkeypatch):
    rng = random.Random(41)
    rows = [(i, [rng.randrange(-400, 400) for _ in range(rng.choice([0, 10, 20]))]) for i in range(-60, 60)]
    rows += [(i, b) for i, b in rows if i % 3 == 0]
    seen = spark.createDataFrame([(i, bytearray(np.array(b, dtype="<i8").tobytes())) for i, b in rows], "line long, bands binary").repartition(4)
    written = []

    def materialise(df, name, free=False):
        written.append((name, df.count()))
        return df

    monkeypatch.setattr(line_dedup, "materialise", materialise)
    monkeypatch.setattr(line_dedup, "CHUNK", 100)
    want = {}
    for line, bands in rows:
        for b in bands:
            want.setdefault(b, set()).add(line)
    got = {(r["a"], r["b"]) for r in line_dedup.candidates(seen).collect()}
    assert got == {(x, min(v)) for v in want.values() for x in v if x != min(v)}
    assert len(written) == line_dedup.PASSES and all(n < 0.7 * sum(k for _, k in written) for _, n in written)
    assert line_dedup.candidates(seen.limit(0)).count() == 0


def test_band_recall_at_the_threshold():
    rng = np.random.default_rng(11)
    hits = {"short": 0, "long": 0}
    n = 300
    for kind, size in (("short", 40), ("long", 300)):
        differ = int(size * 0.2 / 1.8)
        for _ in range(n):
            tokens = rng.integers(0, 1 << 63, size + differ, dtype=np.int64).astype(np.uint64)
            pair = [tokens[:size], np.concatenate([tokens[: size - differ], tokens[size:]])]
            make = line_dedup.by_functions if kind == "short" else line_dedup.by_bins
            b = line_dedup.bands(make(np.concatenate(pair), np.array([0, size, 2 * size])), 0)
            hits[kind] += bool((b[0] == b[1]).any())
    assert min(hits.values()) >= 0.97 * n


def test_repeated_words_of_very_different_lengths(spark):
    words = "alpha beta gamma delta epsilon zeta eta theta iota kappa lambda mu".split()
    pairs = [("-" * 40, "-" * 120), ("word " * 8, "word " * 40), (" ".join(words), " ".join(words * 30)), ("=" * 9, "=" * 20_000)]
    for pair in pairs:
        raw = [p.encode() for p in pair]
        one, other = line_dedup.distinct_shingles(raw)
        assert len(np.intersect1d(one, other)) * 100 >= line_dedup.PERCENT * len(np.union1d(one, other))
        buf = "\n".join(pair).encode()
        line, band = line_dedup.signatures(line_dedup.Lines(np.frombuffer(buf, dtype=np.uint8), np.array([0, len(buf)])))
        assert np.intersect1d(band[line == 0], band[line == 1]).size
    docs = spark.createDataFrame([(2 * i + j, text) for i, pair in enumerate(pairs) for j, text in enumerate(pair)], "doc_id long, text string")
    left = {r["doc_id"]: r["text"] for r in line_dedup.drop_lines(docs).collect()}
    assert all(left[2 * i] == pair[0] and left[2 * i + 1] == "" for i, pair in enumerate(pairs))

@pytest.mark.parametrize("few", [16, 2])
def test_blocks_of_a_large_group_are_sent_to_few_tasks(spark, monkeypatch, few):
    monkeypatch.setattr(groups, "BLOCK_SETS", 5)
    monkeypatch.setattr(groups, "FEW_BLOCKS", few)
    rng = np.random.default_rng(17)
    base = [rng.choice(4000, 40, replace=False) for _ in range(30)]
    sets = [np.unique(np.append(rng.permutation(base[i % 30])[: 38 + i % 3], 5000 + i)).astype("<u8") for i in range(60)]
    members = spark.createDataFrame([(7, i, len(s)) for i, s in enumerate(sets)], "component long, id long, n long")
    data = spark.createDataFrame([(i, bytearray(s.tobytes())) for i, s in enumerate(sets)], "id long, data binary")
    sent = spark.sparkContext.accumulator(0)

    def decode(cells):
        sent.add(len(cells))
        return [np.frombuffer(c, dtype="<u8") for c in cells]

    parent = list(range(60))
    for a in range(60):
        for b in range(a):
            if 100 * len(np.intersect1d(sets[a], sets[b])) >= 80 * len(np.union1d(sets[a], sets[b])):
                x, y = find(parent, a), find(parent, b)
                parent[max(x, y)] = min(x, y)
    for bytes_ in (1 << 28, 1):  # all tiles at once, and in shares
        monkeypatch.setattr(groups, "SHARE_BYTES", bytes_, raising=False)
        before = sent.value
        tree = list(range(60))
        for r in groups.grouped_links(members, data, decode, 80).collect():
            x, y = find(tree, r["a"]), find(tree, r["b"])
            tree[max(x, y)] = min(x, y)
        assert [find(tree, i) for i in range(60)] == [find(parent, i) for i in range(60)]
        assert sent.value - before <= 8 * 60  # 12 blocks: every set to 11 other blocks, or to 3 tiles, besides its own and that of leaders


# ---- components ----


@pytest.mark.parametrize("chunk", [50, 500_000])
def test_components(spark, chunk, monkeypatch):
    monkeypatch.setattr(components, "CHUNK", chunk)
    rng = random.Random(1)
    edges = [(rng.randrange(300), rng.randrange(300)) for _ in range(140)] + [(i, i + 1) for i in range(1000, 1040)] + [(5, 5)]
    parent = list(range(1100))
    for a, b in edges:
        x, y = find(parent, a), find(parent, b)
        parent[max(x, y)] = min(x, y)
    got = {r["node"]: r["component"] for r in components.components(spark.createDataFrame(edges, "a long, b long")).collect()}
    nodes = {v for e in edges if e[0] != e[1] for v in e}
    assert got == {v: find(parent, v) for v in nodes}
    assert components.components(spark.createDataFrame([], "a long, b long")).count() == 0
