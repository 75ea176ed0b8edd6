import hashlib
import re
import zlib
from collections import Counter
from itertools import combinations

import numpy as np
import pytest
from pyspark.sql import functions as F

from netseg.llm import chat, decontaminate, embeddings, lines, minhash, mixing, quality, sharding, suffixes, toxicity
from netseg.llm.components import components
from netseg.llm.labelled import held_out

RNG = np.random.default_rng(5)
SYLLABLES = ["th", "er", "on", "an", "re", "he", "in", "ed", "nd", "ha", "é", "ß"]


def words(n, rng=RNG):
    return " ".join("".join(rng.choice(SYLLABLES, rng.integers(1, 5))) for _ in range(n))


def documents(spark, rows):
    full = [(d, t, "en", f"src{i % 7}", len(t or "")) for i, (d, t) in enumerate(rows)]
    return spark.createDataFrame(full, "doc_id long, text string, lang string, source string, n_chars long")


EDGES = [(None, "a null id"), (1, None), (2, ""), (3, "   \n\t"), (4, "one"), (5, "One"), (6, "tie tie tie tie"), (6, "tie tie tie tie"), (7, "x" * 5000), (8, "é" * 300 + " ß")]


CLASHES = ("_d", "_x", "_e", "d", "x", "gone", "lines", "row", "h", "w", "rest", "cut", "room", "order", "range", "epoch", "tokens", "leaf", "_tokens", "_domain", "_lang", "_source", "vslot", "nth", "start", "starts", "places", "n", "rep", "y", "p", "odd name")


@pytest.fixture(scope="module")
def edge_docs(spark):
    return documents(spark, EDGES).withColumn("hit", F.lit("clash")).withColumn("score", F.lit(1)).withColumn("n_lines", F.lit(2)).withColumn("domain", F.lit("z")).withColumns({c: F.lit(9) for c in CLASHES})


@pytest.fixture(scope="module")
def labels(spark):
    return spark.createDataFrame([(i, i % 2, (i + 1) % 2) for i in range(9)] + [(None, 1, 1), (3, None, None)], "doc_id long, quality int, toxic int")


@pytest.fixture(scope="module")
def items(spark):
    return spark.createDataFrame([(1, "one"), (2, None), (3, ""), (None, "tie tie")], "item_id long, text string")


def edge_calls(docs, labels, items):
    return {
        "lines": lambda: lines.deduplicated(docs),
        "quality": lambda: quality.scored(docs, labels),
        "suffixes": lambda: suffixes.deduplicated(docs),
        "minhash": lambda: minhash.near_duplicates(docs),
        "mixing": lambda: mixing.mixed(docs, mixing.Mixing(budget=1.0, epochs=1)),
        "decontaminate": lambda: decontaminate.contamination(docs, items),
        "toxicity": lambda: toxicity.scored(docs, labels, spans=True),
        "sharding": lambda: sharding.sharded(docs),
    }


@pytest.mark.parametrize("name", ["lines", "quality", "suffixes", "minhash", "mixing", "decontaminate", "toxicity", "sharding"])
def test_odd_rows_and_clashing_columns(edge_docs, labels, items, name):
    rows = edge_calls(edge_docs, labels, items)[name]().collect()
    if name != "mixing":
        assert len(rows) == len(EDGES)
    assert len({len(r) for r in rows}) <= 1


@pytest.mark.parametrize("name", ["lines", "quality", "suffixes", "minhash", "mixing", "decontaminate", "toxicity", "sharding"])
def test_empty_tables(spark, edge_docs, labels, items, name):
    assert edge_calls(edge_docs.limit(0), labels.limit(0), items.limit(0))[name]().collect() == []


@pytest.mark.parametrize("name", ["quality", "toxicity", "decontaminate"])
def test_empty_side_tables(edge_docs, labels, items, name):
    assert len(edge_calls(edge_docs, labels.limit(0), items.limit(0))[name]().collect()) == len(EDGES)


def test_components(spark):
    edges = [(1, 2), (2, 3), (9, 8), (5, 5), (None, 4), (8, 7), (20, 3)] + [(100 + i, 101 + i) for i in range(40)]
    got = {r.node: r.component for r in components(spark.createDataFrame(edges, "u long, v long")).collect()}
    assert got == {1: 1, 2: 1, 3: 1, 20: 1, 7: 7, 8: 7, 9: 7} | {100 + i: 100 for i in range(41)}


def set_of(text, n):
    w = re.findall(r"[^\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m[0].lower(), text or ""))
    return {tuple(w[i : i + n]) for i in range(len(w) - n + 1)} if len(w) >= n else ({tuple(w)} if w else set())


@pytest.mark.parametrize("shingle", [2, 5])
def test_minhash_equals_brute_force(spark, shingle):
    rng = np.random.default_rng(shingle)
    rows, d = [], 0
    for _ in range(12):
        base = words(int(rng.integers(3, 120)), rng).split()
        for _ in range(int(rng.integers(1, 9))):
            copy = list(base)
            for _ in range(int(rng.integers(0, 6))):
                copy[int(rng.integers(len(copy)))] = words(1, rng)
            rows.append((d, " ".join(copy)))
            d += 1
    rows += [(d + i, "the same tail " * 3 + words(2, rng)) for i in range(10)] + [(d + 11, None), (d + 12, "")]
    sets = {i: set_of(t, shingle) for i, t in rows}
    root = {i: i for i in sets}

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    for a, b in combinations(sorted(sets), 2):
        if sets[a] and sets[b] and 100 * len(sets[a] & sets[b]) >= 80 * len(sets[a] | sets[b]):
            p, q = find(a), find(b)
            root[max(p, q)] = min(p, q)
    got = {r.doc_id: (r.n_shingles, r.component_id, r.kept) for r in minhash.near_duplicates(documents(spark, rows), minhash.NearDedup(shingle=shingle)).collect()}
    assert got == {i: (len(s), find(i), find(i) == i) for i, s in sets.items()}


def brute_bytes(rows):
    seen, out = set(), {}
    for d, t in sorted(rows):
        b = (t or "").encode()
        gone = bytearray(len(b))
        for i in range(len(b) - 99):
            w = b[i : i + 100]
            if w in seen:
                gone[i : i + 100] = b"\1" * 100
            seen.add(w)
        kept = bytes(x for x, g in zip(b, gone) if not g)
        spans = sum(g and (i == 0 or not gone[i - 1]) for i, g in enumerate(gone))
        out[d] = (len(b), sum(gone), spans, hashlib.sha256(kept).hexdigest())
    return out


@pytest.mark.parametrize("hot, hash_bits", [(20000, 64), (1, 64), (20000, 3), (1, 10)])
def test_suffixes_equal_brute_force(spark, hot, hash_bits):
    """Few bits of hash: most equal hashes are collisions, and only the bytes tell."""
    rng = np.random.default_rng(8)
    passages = [words(int(rng.integers(15, 60)), rng) for _ in range(5)]
    rows = []
    for d in range(60):
        parts = [words(int(rng.integers(0, 40)), rng)]
        for _ in range(int(rng.integers(0, 3))):
            p = passages[int(rng.integers(5))]
            cut = int(rng.integers(0, max(1, len(p) - 99)))
            parts += [p[cut : cut + int(rng.integers(95, 200))], words(int(rng.integers(0, 30)), rng)]
        rows.append((d, " ".join(parts)))
    rows += [(60, rows[3][1]), (61, rows[3][1]), (62, "ab" * 400), (63, "z" * 350), (64, "z" * 99), (65, "z" * 100), (66, None)]
    got = {r.doc_id: (r.n_bytes, r.n_removed, r.n_spans, r.kept_sha256) for r in suffixes.deduplicated(documents(spark, rows), suffixes.SubstringDedup(hot=hot, hash_bits=hash_bits)).collect()}
    assert got == brute_bytes(rows)


def test_suffix_order_is_lexicographic():
    data = np.frombuffer(("abracadabra" * 3 + "banana").encode(), dtype=np.uint8)
    hashed = suffixes.PrefixHash(data)
    start = np.arange(len(data) - 8)
    with np.errstate(over="ignore"):
        order = suffixes.suffix_order(data, hashed, start, np.zeros(len(start), dtype=np.int64), 8)
    ours = [data[s : s + 8].tobytes() for s in start[order]]
    assert ours == sorted(ours)
    assert all(a < b for a, b, x, y in zip(order, order[1:], ours, ours[1:]) if x == y)


def test_suffixes_are_hashed_once_and_sorted_by_their_bytes():
    class Counted(suffixes.PrefixHash):
        asked = 0

        def raw(self, a, b):
            self.asked += len(a)
            return super().raw(a, b)

    rng = np.random.default_rng(9)
    data = rng.integers(97, 99, 5000).astype(np.uint8)
    data[2500:4900] = data[:2400]
    hashed = Counted(data)
    start, group = np.tile(np.arange(4900), 2), np.repeat([3, 7], 4900)
    with np.errstate(over="ignore"):
        order = suffixes.suffix_order(data, hashed, start, group, 100)
    assert hashed.asked == len(start)
    keys = [(group[i], data[start[i] : start[i] + 100].tobytes(), i) for i in order]
    assert keys == sorted(keys)
    found = np.zeros(len(start), dtype=bool)
    found[order] = suffixes._repeats(data, start[order], group[order], 100)
    seen = set()
    for i in range(len(start)):
        key = (group[i], data[start[i] : start[i] + 100].tobytes())
        assert found[i] == (key in seen)
        seen.add(key)


def test_embeddings_equal_brute_force(spark):
    rng = np.random.default_rng(4)
    rows, v = [], 0
    for label in (0, 1, 2):
        for _ in range(20):
            c = rng.normal(size=16)
            for _ in range(int(rng.integers(1, 12))):
                rows.append((v, (c + rng.normal(size=16) * rng.choice([0.0, 0.05, 0.2])).tolist(), label))
                v += 1
    rows += [(v, None, 1), (v + 1, [0.0] * 16, 1), (v + 2, [float("nan")] * 16, 1), (v + 3, rows[0][1], None), (v + 4, [1.0, None], 0), (v + 5, rows[5][1], rows[5][2])]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>, label int").withColumn("extra", F.lit(1))
    usable = {i: (np.array(x) / np.linalg.norm(x), y) for i, x, y in rows if x is not None and y is not None and None not in x and np.isfinite(x).all() and np.any(x)}
    links = {i: set() for i, _, _ in rows}
    for (i, (a, p)), (j, (b, q)) in combinations(usable.items(), 2):
        if p == q and len(a) == len(b) and a @ b >= 0.98:
            links[i].add(j)
            links[j].add(i)

    def reach(i):
        seen, todo = {i}, [i]
        while todo:
            for j in links[todo.pop()] - seen:
                seen.add(j)
                todo.append(j)
        return min(seen)

    got = {r.vec_id: (r.n_links, r.component_id, r.kept) for r in embeddings.near_duplicates(df, embeddings.VectorDedup(count_block=8, block=64, window=16)).collect()}
    assert got == {i: (len(links[i]), reach(i), reach(i) == i) for i in links}


def item_words(t):
    return re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", re.sub("[A-Z]", lambda m: m[0].lower(), t or ""))


@pytest.mark.parametrize("block_words", [2_000_000, 40])
def test_contamination_equals_brute_force(spark, block_words):
    rng = np.random.default_rng(9)
    bench = [(i, words(int(rng.integers(1, 40)), rng)) for i in range(12)] + [(90, "one two three"), (91, None), (92, "!!")]
    rows = []
    for d in range(50):
        text = words(int(rng.integers(0, 60)), rng)
        if d % 2:
            w = bench[int(rng.integers(12))][1].split()
            a = int(rng.integers(0, max(1, len(w) - 9)))
            text += ", " + " - ".join(w[a : a + int(rng.integers(8, 14))]).upper() + ". " + words(5, rng)
        rows.append((d, text + " One; two three" * (d % 9 == 0)))
    rows += [(60, None), (61, "")]
    expected = {}
    for d, t in rows:
        w, hit, found = item_words(t), set(), set()
        for i, b in bench:
            v = item_words(b)
            n = min(10, len(v))
            windows = {tuple(v[k : k + n]) for k in range(len(v) - n + 1)} if n else set()
            for k in range(len(w) - n + 1):
                if n and tuple(w[k : k + n]) in windows:
                    hit |= set(range(k, k + n))
                    found.add(str(i))
        expected[d] = (len(w), len(hit), len(found), hashlib.sha256(",".join(sorted(found)).encode()).hexdigest(), bool(hit))
    items = spark.createDataFrame(bench, "item_id long, text string")
    got = decontaminate.digest(decontaminate.contamination(documents(spark, rows), items, decontaminate.Decontamination(block_words=block_words))).collect()
    assert {r.doc_id: tuple(r)[1:] for r in got} == expected


def test_lines_keep_first_and_delete_later(spark):
    long = words(60)
    three = "a b\nc d\ne f"
    rows = [(1, f"{long}\nown line"), (2, f"start\n{long}\nend"), (3, f"x\n{three}\ny"), (4, f"{three}\n{three}"), (5, "a b\nc d"), (6, "\n\n\n\n"), (7, "\n\n\n\n")]
    got = {r.doc_id: (r.text, r.n_removed) for r in lines.deduplicated(documents(spark, rows)).collect()}
    assert got[1] == (rows[0][1], 0) and got[2] == ("start\nend", 1) and got[3][1] == 0
    assert got[4] == ("", 6) and got[5][1] == 0 and got[6] == ("\n\n\n\n", 0) == got[7]


def brute_lines(rows, min_words=50, min_lines=3):
    """Lines left: every run of every length is compared with all that start earlier."""
    seen, out = {}, {}
    texts = {d: t.split("\n") for d, t in sorted(rows)}
    for d, ls in texts.items():
        for i in range(len(ls)):
            for j in range(i + 1, len(ls) + 1):
                seen.setdefault(tuple(ls[i:j]), (d, i))
    for d, ls in texts.items():
        gone = set()
        for i in range(len(ls)):
            for j in range(i + 1, len(ls) + 1):
                if (j - i >= min_lines or sum(len(x.split()) for x in ls[i:j]) >= min_words) and seen[tuple(ls[i:j])] < (d, i):
                    gone |= set(range(i, j))
        out[d] = ("\n".join(x for i, x in enumerate(ls) if i not in gone), len(gone))
    return out


def test_whole_runs_go_with_their_short_last_lines(spark):
    rng = np.random.default_rng(12)
    passage = "\n".join(words(n, rng) for n in (60, 30, 15))
    rows = [(1, f"a b\n{passage}\nc d"), (2, f"e f\n{passage}\ng h"), (3, passage.split("\n")[0] + "\nx")]
    pool = [words(n, rng) for n in (60, 55, 30, 25, 20, 4, 3, 2)]
    rows += [(10 + d, "\n".join(pool[int(rng.integers(8))] if rng.random() < 0.8 else words(2, rng) for _ in range(int(rng.integers(1, 9))))) for d in range(40)]
    got = {r.doc_id: (r.text, r.n_removed) for r in lines.deduplicated(documents(spark, rows)).collect()}
    assert got[2] == ("e f\ng h", 3) and got[3] == ("x", 1)
    assert got == brute_lines(rows)


def test_lines_match_by_their_fingerprints(spark):
    """Runs of three lines with equal outer lines: the middle one, where it is the fingerprint, tells them apart."""
    rows = [(d, f"outer one\nmiddle {d}\nouter two") for d in range(40)] + [(50, "outer one\nmiddle 7\nouter two")]
    got = {r.doc_id: r.n_removed for r in lines.deduplicated(documents(spark, rows)).collect()}
    assert got == {d: 0 for d in range(40)} | {50: 3}
    marks = lines.fingerprints(documents(spark, rows).selectExpr("doc_id d", "xxhash64(text) x", "text"), lines.LineDedup()).collect()
    assert len(marks) == len(rows)  # one window a text, one fingerprint a window
    assert len({m.p for m in marks}) == 2  # the middle one, and the smaller of the outer ones
    assert {m.value for m in marks if m.p == 1}.isdisjoint({m.value for m in marks if m.p != 1})


def test_mix_redistributes_among_siblings_first(spark):
    rows = [("a", "en", "s1", 100), ("a", "en", "s2", 1000), ("a", "de", "s3", 1000), ("b", "en", "s4", 5000)]
    df = spark.createDataFrame(rows, "_domain string, _lang string, _source string, tokens long").withColumn("records", F.lit(1))
    opts = mixing.Mixing(domains={"a": 1.0, "b": 1.0}, languages={"en": 1.0, "de": 1.0}, budget=2000 / 7100, epochs=1)
    got = {r._source: r.budget for r in mixing.leaf_budgets(df, opts).collect()}
    assert got == {"s1": 100, "s2": 400, "s3": 500, "s4": 1000}
    opts = mixing.Mixing(domains={"a": 9.0, "b": 1.0}, languages={"en": 1.0, "de": 1.0}, budget=4000 / 7100, epochs=1)
    got = {r._source: r.budget for r in mixing.leaf_budgets(df, opts).collect()}
    assert got == {"s1": 100, "s2": 1000, "s3": 1000, "s4": 1900}


def test_mix_draws_epochs_and_prefix(spark):
    docs = documents(spark, [(i, "x" * 40) for i in range(70)])
    got = mixing.mixed(docs, mixing.Mixing(domains={}, languages={}, budget=1.5, epochs=2)).collect()
    assert sum(r.tokens for r in got) == pytest.approx(1.5 * 700, abs=7 * 10)
    assert Counter(r.epoch for r in got)[0] == 70
    assert got == mixing.mixed(docs.repartition(5), mixing.Mixing(domains={}, languages={}, budget=1.5, epochs=2)).collect() or sorted(got) == sorted(mixing.mixed(docs.repartition(5), mixing.Mixing(domains={}, languages={}, budget=1.5, epochs=2)).collect())


def test_preference_pairs(spark):
    turns = [(0, 0, "user", "q"), (0, 1, "assistant", "good"), (1, 0, "user", "q"), (1, 1, "assistant", "bad!"), (2, 0, "user", "alone"), (4, 0, "user", "s"), (4, 1, "assistant", "t"), (5, 0, "user", "s"), (None, 0, "user", "z")]
    df = spark.createDataFrame(turns, "conv_id long, turn long, role string, text string").withColumn("prompt", F.lit(1))
    got = {r.pair_id: r for r in chat.preference_pairs(chat.adjacent_pairs(df)).collect()}
    assert got[0].n_common == 1 and got[0].complete
    assert got[0].prompt == "<|im_start|>user\nq<|im_end|>\n"
    a = got[0].chosen_spans[0]
    assert got[0].chosen[a.begin : a.end] == "good<|im_end|>"
    b = got[0].rejected_spans[0]
    assert got[0].rejected[b.begin : b.end] == "bad!<|im_end|>"
    assert not got[1].complete and got[1].rejected == "" and got[2].n_common == 1 and not got[2].complete
    assert chat.preference_pairs(chat.adjacent_pairs(df.limit(0))).collect() == []


def test_shards(spark):
    docs = documents(spark, [(i, "x" * int(RNG.integers(0, 900))) for i in range(3000)] + [(7, None), (None, "y")])
    rows = sharding.sharded(docs).collect()
    load, slots = Counter(), {}
    for r in rows:
        load[r.shard] += r.size
        slots.setdefault(r.shard, []).append(r.slot)
    assert len(load) == 40 and max(load.values()) - min(load.values()) <= 1000
    assert all(sorted(s) == list(range(len(s))) for s in slots.values())
    assert all(r.text_crc32 == zlib.crc32(b"") for r in rows if r.doc_id == 7 and r.size == 16)


def test_shard_maps_are_edited(spark, tmp_path):
    sizes = {v: int(RNG.integers(1, 1000)) for v in range(512)}
    opts = sharding.Sharding(shards=8, slots=512)
    one = sharding.pack(sizes, opts)
    two = sharding.rebalanced(one, sizes, 9)
    assert all(two[v] in (one[v], 8) for v in one)
    load = Counter()
    for v, s in two.items():
        load[s] += sizes[v]
    assert max(load.values()) < 1.1 * min(load.values())
    for version, placed in ((1, one), (2, two)):
        sharding.save_map(sharding.map_rows(spark, placed, sizes, version), str(tmp_path / "map"))
    assert sharding.load_map(spark, str(tmp_path / "map"))[:2] == (2, two)
    assert sharding.load_map(spark, str(tmp_path / "map"), 1)[1] == one
    assert set(sharding.rebalanced(two, sizes, 8).values()) == set(range(8))


def test_shards_follow_the_stored_map(spark, tmp_path):
    """Brute force: slots and shards from the stored map alone, before and after it is edited."""
    docs = documents(spark, [(i, "x" * int(RNG.integers(0, 900))) for i in range(1500)])
    folder = str(tmp_path / "slots")
    opts = sharding.Sharding(shards=8, slots=256)
    one = {r.doc_id: r for r in sharding.sharded(docs, opts, folder).collect()}
    assert sharding.rebalance(spark, folder, 9) == 2
    two = {r.doc_id: r for r in sharding.sharded(docs, opts, folder).collect()}
    for rows, version in ((one, 1), (two, 2)):
        stored = sharding.load_map(spark, folder, version)[1]
        nth = Counter()
        for r in sorted(rows.values(), key=lambda r: (stored[r.vslot], r.vslot, r.doc_id)):
            assert (r.shard, r.slot, r.map_version) == (stored[r.vslot], nth[r.shard], version)
            nth[r.shard] += 1
    assert all(two[d].shard in (one[d].shard, 8) and two[d].vslot == one[d].vslot for d in one)
    assert any(two[d].shard == 8 for d in one)


def test_held_out_rows(spark):
    df = spark.range(200).select(F.col("id").alias("doc_id"), held_out(3, 1).alias("q"), held_out(5, 0).alias("t"))
    for r in df.collect():
        assert r.q == (zlib.crc32(str(r.doc_id).encode()) % 3 == 1) and r.t == (zlib.crc32(str(r.doc_id).encode()) % 5 == 0)


def test_toxicity_learns_from_documents_and_locates_sentences(spark):
    rng = np.random.default_rng(6)
    rows, known = [], []
    for d in range(600):
        s = [words(8, rng) for _ in range(5)]
        bad = d % 4 == 0
        if bad:
            s[2] = s[2] + " " + str(rng.choice(["grumble", "snarlish"])) + " thing"
        rows.append((d, ". ".join(s) + "."))
        known.append((d, 1, int(bad)))
    labels = spark.createDataFrame(known, "doc_id long, quality int, toxic int")
    got = {r.doc_id: r for r in toxicity.scored(documents(spark, rows), labels, spans=True).collect()}
    out = [r for r in got.values() if r.held_out]
    assert np.mean([r.predicted == (r.doc_id % 4 == 0) for r in out]) > 0.95
    for r in out:
        if r.predicted and r.doc_id % 4 == 0:
            assert any(w in r.text.encode()[s.begin : s.end].decode() for s in r.offending for w in ("grumble", "snarlish"))


def test_quality_on_held_out_rows(spark):
    rng = np.random.default_rng(7)
    rows, known = [], []
    for d in range(500):
        good = d % 3 > 0
        t = words(60, rng)
        rows.append((d, t if good else " ".join(w + "%%" for w in t.upper().split())))
        known.append((d, int(good), 0))
    labels = spark.createDataFrame(known, "doc_id long, quality int, toxic int")
    got = quality.scored(documents(spark, rows), labels).collect()
    out = [r for r in got if r.held_out]
    assert np.mean([r.predicted == int(r.doc_id % 3 > 0) for r in out]) > 0.95
    assert all(0 <= r.score <= 1 for r in got)


def test_isotonic_levels_rise():
    s, y = RNG.normal(size=300), RNG.integers(0, 2, 300)
    knots, levels = quality.isotonic(s, y.astype(float))
    assert (np.diff(knots) >= 0).all() and (np.diff(levels) >= 0).all()
    assert levels.min() >= 0 and levels.max() <= 1
