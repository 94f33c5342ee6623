"""Training-data operators against brute force, and on odd rows: nulls, empty and very long texts, ties, repeats,
empty tables, clashing columns."""

import hashlib
import random
import re
import uuid
import zlib
from collections import Counter

import numpy as np
import pytest
import xxhash
from pyspark.sql import functions as F

from spark_perturb.llm import common, embed_dedup, exact_dedup, mixing, packing, quality, sharding, simhash, token_counts, tokens, toxicity, warc

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, rank int, kept boolean, size string, `a.b` string"
WS = re.compile(r"[\x20\x09-\x0D]+")


def odd_rows():
    rng = random.Random(5)
    word = lambda: "".join(rng.choice("abcdeé") for _ in range(rng.randint(1, 7)))
    texts = [" ".join(word() for _ in range(rng.randint(1, 60))) for _ in range(40)]
    texts += [texts[0], texts[0].replace(" ", "\n"), texts[0] + " ", texts[1], None, "", " \t\n", "x", "X", "one two", " ".join(word() for _ in range(60000)), "a" * 200000]
    base = " ".join(word() for _ in range(400))
    texts += [base, base + " tail", "lead " + base]
    rows = [(i, t, None if i % 7 == 0 else "en", [None, "s1", "s2", "hot", "hot", "hot"][i % 6], None, 1, None, "z", "q") for i, t in enumerate(texts)]
    rows += [rows[3], rows[3], (None, "no id", None, None, None, None, None, None, None), (None, None, None, None, None, None, None, None, None)]
    return rows


@pytest.fixture(scope="module")
def odd(spark):
    return spark.createDataFrame(odd_rows(), SCHEMA).repartition(3).cache()


@pytest.fixture(scope="module")
def empty(spark):
    return spark.createDataFrame([], SCHEMA)


@pytest.fixture(scope="module")
def labels(spark):
    return spark.createDataFrame([(i, int(i % 5 != 0), int(i % 4 == 0)) for i in range(40)] + [(None, 1, 0), (3, None, None)], "doc_id long, quality int, toxic int")


def words(t):
    return re.findall(r"[^\x20\x09-\x0D]+", t or "")


def test_exact_dedup(odd, empty):
    got = exact_dedup.dedup_report(odd).collect()
    rows = odd_rows()
    groups = {}
    for r in rows:
        groups.setdefault(hashlib.sha256(WS.sub("", r[1] or "").encode()).hexdigest(), []).append(r)
    assert len(got) == len(rows)
    for sha, members in groups.items():
        best = min(members, key=lambda r: (-len(r[1] or ""), r[0] is None, r[0] or 0))
        mine = [g for g in got if g["text_sha256"] == sha]
        assert len(mine) == len(members) and {g["keep_id"] for g in mine} == {best[0]} and {g["group_size"] for g in mine} == {len(members)}
        assert sum(g["kept"] for g in mine) == 1 and next(g for g in mine if g["kept"])["doc_id"] == best[0]
    assert exact_dedup.dedup_report(empty).count() == 0
    small = exact_dedup.dedup_report(odd, bits=64)  # a full filter lets all through and changes nothing
    assert Counter(map(tuple, got)) == Counter(map(tuple, small.collect()))
    for kept in (exact_dedup.drop_duplicates(odd), exact_dedup.drop_duplicates(odd, bits=64)):
        assert kept.columns == odd.columns
        got = kept.collect()
        best = {sha: min(m, key=lambda r: (-len(r[1] or ""), r[0] is None, r[0] or 0)) for sha, m in groups.items()}
        assert Counter((r["doc_id"], r["text"]) for r in got) == Counter(b[:2] for b in best.values())
    share = exact_dedup.straight_share(odd).first()
    assert (share["rows"], share["straight"], share["alone"]) == (len(rows), sum(len(m) == 1 for m in groups.values()), sum(len(m) == 1 for m in groups.values()))
    assert exact_dedup.drop_duplicates(empty).count() == 0


def test_filter_bits():
    assert [common.filter_bits(n) for n in (0, 1, 1 << 21, (1 << 21) + 1, 1 << 40)] == [1 << 25, 1 << 25, 1 << 25, 1 << 26, 1 << 29]


def test_clashing_names(spark, empty):
    """Columns named like those that the operators add on the way pass through unharmed."""
    names = "__sha __n_cp __again __g_sha __g_n __g_id __word __map __word_1 __mix_id __mix_n __mix_k __gone __toxicity g_sha g_n sha n_cp row_no word map".split()
    rows = [(i, f"text {'same' if i < 4 else i * i} of some words", "s", *(f"{c}-{i}" for c in names)) for i in range(12)]
    docs = spark.createDataFrame(rows, ["doc_id", "text", "source", *names])
    kept = exact_dedup.drop_duplicates(docs).collect()
    assert sorted(map(tuple, kept)) == [rows[0], *rows[4:]]
    near = simhash.drop_near_duplicates(docs)
    assert near.columns == docs.columns and set(map(tuple, near.collect())) <= set(rows)
    mixed = mixing.mix(docs)
    assert mixed.columns == docs.columns and set(map(tuple, mixed.collect())) <= set(rows)
    marks = spark.createDataFrame([], "doc_id long, quality int, toxic int")
    assert sorted(map(tuple, toxicity.drop_toxic(docs, marks).collect())) == rows
    vectors = docs.withColumn("embedding", F.array(F.col("doc_id").cast("double"), F.lit(1.0)))
    left = embed_dedup.drop_near_vectors(vectors, id_col="doc_id")
    assert left.columns == vectors.columns and 0 < left.count() <= 12


def brute_print(t):
    t = "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in t or "")
    w = words(t)
    if not w:
        return 0
    sh = [" ".join(w[i : i + 3]) for i in range(len(w) - 2)] if len(w) > 2 else [" ".join(w)]
    h = [xxhash.xxh64_intdigest(s.encode(), 42) for s in sh]
    return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))


def components(ids, linked):
    root = {i: i for i in ids}

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    for k, a in enumerate(ids):
        for b in ids[:k]:
            if linked(a, b):
                x, y = find(a), find(b)
                root[max(x, y)] = min(x, y)
    return {i: find(i) for i in ids}


def test_simhash(odd, empty):
    got = simhash.simhash_report(odd).collect()
    prints = {r[0]: brute_print(r[1]) for r in odd_rows() if r[0] is not None}
    comp = components(sorted(prints), lambda a, b: (prints[a] ^ prints[b]).bit_count() <= 3)
    assert len(got) == len(odd_rows())
    for g in got:
        if g["doc_id"] is not None:
            assert (g["fingerprint"], g["component_id"]) == (f"{prints[g['doc_id']]:016x}", comp[g["doc_id"]])
    kept = simhash.drop_near_duplicates(odd)
    assert kept.columns == odd.columns
    assert {r["doc_id"] for r in kept.collect()} - {None} == set(comp.values())
    assert simhash.simhash_report(empty).count() == 0


def test_near_copies(odd, empty, spark, monkeypatch):
    import corpus_pipeline as cp
    from spark_perturb.llm import near_copies

    def shingles(t):
        w = words("".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in t or ""))
        return {tuple(w[k : k + 5]) for k in range(max(1, len(w) - 4))}

    def near(x, y):
        return 5 * len(x & y) >= 4 * len(x | y)

    rng = random.Random(11)
    word = lambda: "".join(rng.choice("abcdefg") for _ in range(4))
    passage, texts = " ".join(word() for _ in range(30)), []
    for k in range(25):
        base = [word() for _ in range(rng.randint(20, 200))] + (passage.split() if k % 2 else [])
        for _ in range(40 if k == 7 else rng.choice([1, 2, 3, 6])):  # up to one changed word in fifty
            w = list(base)
            for at in rng.sample(range(len(w)), rng.randint(0, max(1, len(w) // 50))):
                w[at] = word()
            texts.append(" ".join(w).upper() if rng.random() < 0.3 else "\n".join(w))
    rng.shuffle(texts)
    rows = list(enumerate(texts))
    docs = spark.createDataFrame(rows, "doc_id long, text string").repartition(3).cache()
    sets = {i: shingles(t) for i, t in rows}
    comp = components(sorted(sets), lambda a, b: near(sets[a], sets[b]))
    pairs = [(a, b) for a in sets for b in sets if a < b and near(sets[a], sets[b])]
    far = [p for p in pairs if (brute_print(texts[p[0]]) ^ brute_print(texts[p[1]])).bit_count() > simhash.RADIUS]
    assert len(far) > 50  # what fingerprints within three bits do not join
    for most, sampled in ((near_copies.ALL_PAIRS, 1), (2, 32)):
        monkeypatch.setattr(near_copies, "ALL_PAIRS", most)
        monkeypatch.setattr(near_copies, "SAMPLED", sampled)
        kept = {r["doc_id"] for r in cp.drop_near_copies(spark, docs, "").collect()}
        assert not [p for p in pairs if kept.issuperset(p)]
        assert all(comp[i] in kept for i in sets) and len(kept) < len(rows)
    monkeypatch.undo()
    kept = near_copies.drop_near_copies(odd)
    assert kept.columns == odd.columns and kept.filter("doc_id is null").count() == odd.filter("doc_id is null").count()
    sets = {r[0]: shingles(r[1]) for r in odd_rows() if r[0] is not None}
    assert {r["doc_id"] for r in kept.collect()} - {None} == set(components(sorted(sets), lambda a, b: near(sets[a], sets[b])).values())
    assert near_copies.drop_near_copies(empty).count() == 0


def test_parity_maps_rule_out_no_near_pair():
    from spark_perturb.llm import near_copies as nc

    rng = np.random.default_rng(6)
    ruled_out = far = 0
    for _ in range(400):
        n = int(rng.integers(1, 900))
        x = np.unique(rng.integers(-(1 << 62), 1 << 62, n))
        kept = rng.random(len(x)) < rng.choice([0.1, 0.5, 0.8, 0.9, 0.97])
        y = np.unique(np.r_[x[kept], rng.integers(-(1 << 62), 1 << 62, int(rng.integers(0, n // 8 + 2)))])
        ok = nc.may_be_near(nc.parity_map(x), nc.parity_map(y), len(x), len(y))
        assert ok or not nc.is_near(x, y)
        far += not nc.is_near(x, y)
        ruled_out += not ok
    assert ruled_out > 0.8 * far


def test_group_larger_than_a_task_holds(spark, monkeypatch):
    from spark_perturb.llm import near_copies as nc

    monkeypatch.setattr(nc, "HELD", 8)
    key, ident = np.zeros(500, np.int64), np.arange(500)
    rows = spark.createDataFrame([(int(k), int(i), 10, 0) for k, i in zip(key, ident)] + [(9, 1, 10, 0), (9, 2, 10, 0)], "key long, id long, n int, at int").coalesce(1)
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", 50)
    try:
        got = nc.paired(rows, 4).collect()
    finally:
        spark.conf.unset("spark.sql.execution.arrow.maxRecordsPerBatch")
    assert {(r["a"], r["b"]) for r in got if r["a"] is not None} == {(0, i) for i in range(1, 500)} | {(1, 2)}
    assert sorted(r["id"] for r in got if r["a"] is None) == list(range(1, 500))


def test_listed_ids(spark):

    df = spark.createDataFrame([(i if i % 10 else None, f"t{i}", True) for i in range(60)], "doc_id long, word string, __listed boolean")
    ids = spark.createDataFrame([(i,) for i in range(0, 60, 3)], "x long")
    want = {i for i in range(0, 60, 3) if i % 10}
    inside, outside = common.matching(df, "doc_id", ids), common.without(df, "doc_id", ids)
    assert inside.columns == outside.columns == df.columns
    assert {r["doc_id"] for r in inside.collect()} == want
    assert sorted(str(r["doc_id"]) for r in outside.collect()) == sorted(str(i if i % 10 else None) for i in range(60) if i not in want)


def test_trees_find_all_links():
    rng = random.Random(3)
    values = {rng.getrandbits(64) for _ in range(60)}
    centre = rng.getrandbits(64)
    for _ in range(300):  # a dense ball and a chain
        v = centre
        for b in rng.sample(range(64), rng.randint(0, 5)):
            v ^= 1 << b
        values.add(v)
    v = rng.getrandbits(64)
    for k in range(0, 60, 3):
        values.add(v := v ^ (7 << k))
    values = sorted(values)
    rng.shuffle(values)
    nodes = list(range(len(values)))
    want = components(nodes, lambda a, b: (values[a] ^ values[b]).bit_count() <= 3)
    star = dict(simhash.shard_links(values, nodes))
    assert {n: star.get(n, n) for n in nodes} == want


def test_shard_keys_of_every_length():
    """Any two prints within the radius agree on some key, however many keys there are."""
    rng = random.Random(12)
    lengths = set()
    for n in (10, 1 << 22, 1 << 23, 1 << 33, 1 << 40):
        keys = simhash.shard_keys(n)
        masks = [sum(((1 << w) - 1) << low for low, w in k) for k in keys]
        lengths.add(len(keys))
        assert all(n >> m.bit_count() < 64 or n == 1 << 40 for m in masks)
        for _ in range(500):
            v = rng.getrandbits(64)
            w = v
            for b in rng.sample(range(64), 3):
                w ^= 1 << b
            assert any((v ^ w) & m == 0 for m in masks)
    assert lengths >= {4, 10, 20}


def test_longer_keys_link_the_same(spark):
    rng = random.Random(13)
    values = [rng.getrandbits(64) for _ in range(80)]
    values += [v ^ (1 << rng.randrange(64)) ^ (1 << rng.randrange(64)) for v in values[:40]]
    df = spark.createDataFrame([(v - (1 << 64) if v >> 63 else v, k) for k, v in enumerate(dict.fromkeys(values))], "fp long, node long")
    links = [{tuple(sorted(r)) for r in simhash.link_edges(df, n).collect()} for n in (10, 1 << 30, 1 << 36)]
    assert links[0] == links[1] == links[2] and len(links[0]) >= 30


def test_hot_component(spark):
    from spark_perturb.llm.graph import connected_components

    edges = [(0, i) for i in range(1, 400)] + [(1000 + i, 1001 + i) for i in range(200)] + [(5, 5), (None, 3), (7, 1000)]
    got = dict(map(tuple, connected_components(spark.createDataFrame(edges, "a long, b long")).collect()))
    assert set(got.values()) == {0} and len(got) == 601
    assert connected_components(spark.createDataFrame([], "a long, b long")).count() == 0


def test_mixing(odd, empty, spark, sf_dir):
    rows = mixing.mix_report(odd).collect()
    want = Counter((r[0], len(words(r[1]))) for r in odd_rows())
    assert Counter((r["doc_id"], r["size"]) for r in rows) == want
    size, taken, target = Counter(), Counter(), {}
    for r in rows:
        size[r["source"]] += r["size"]
        taken[r["source"]] += r["taken"]
        target[r["source"]] = r["target"]
        assert 0 <= r["taken"] <= 2 * r["size"]
    assert abs(sum(target.values()) - 1.5 * sum(size.values())) < 1e-6
    for k, s in enumerate(sorted(size, key=lambda x: (x is None, x))):
        assert target[s] <= 2 * size[s] + 1e-9 and abs(taken[s] - target[s]) <= 0.01 * target[s] + 4, (k, s)
    plain = lambda got: Counter((r["doc_id"], r["source"], r["size"], r["target"], r["taken"]) for r in got if r["doc_id"] not in (None, 3))
    assert plain(rows) == plain(mixing.mix_report(odd.repartition(2)).collect())  # rows that repeat an id may change places
    mixed = mixing.mix(odd)
    assert mixed.columns == odd.columns
    assert mixing.mix_report(empty).count() == 0 and mixing.mix(empty).count() == 0
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    a, b = (Counter(map(tuple, mixing.mix_report(docs.repartition(n)).select("doc_id", "taken").collect())) for n in (2, 5))
    assert a == b


def test_sharding(odd, empty, tmp_path):
    out = sharding.write_shards(odd, str(tmp_path / "s"), shards=5).collect()
    assert Counter((r["doc_id"], r["text"], r["a.b"]) for r in out) == Counter((r[0], r[1], r[8]) for r in odd_rows())
    by = {}
    for r in out:
        by.setdefault(r["shard"], []).append(r["slot"])
    assert all(sorted(v) == list(range(len(v))) for v in by.values()) and set(by) <= set(range(5))
    assert sharding.write_shards(empty, str(tmp_path / "e")).count() == 0
    assert (tmp_path / "s").exists() and {p.name for p in (tmp_path / "s").iterdir() if p.is_dir()} == {f"shard={s}" for s in by}
    rep = sharding.shard_report(odd).collect()
    keys = odd.select(F.coalesce(F.col("doc_id").cast("string"), F.lit("")).alias("k")).distinct()
    scores = keys.select("k", F.array(*(F.xxhash64("k", F.lit(sharding.SEED), F.lit(s)) for s in range(25))).alias("x")).collect()
    law = {(r["k"], n): max(range(n), key=lambda s, x=r["x"]: x[s]) for r in scores for n in (24, 25)}
    for r in rep:
        assert r["grown_shard"] in (r["shard"], 24)
    assert Counter((r["doc_id"], r["size"], r["text_crc32"]) for r in rep) == Counter((r[0], len((r[1] or "").encode()) + 8, zlib.crc32((r[1] or "").encode())) for r in odd_rows())
    for r in rep:  # the law, by hand: the highest score among the shards
        key = "" if r["doc_id"] is None else str(r["doc_id"])
        assert r["law"] == "key" and (r["shard"], r["grown_shard"]) == tuple(law[key, n] for n in (24, 25))
    whole = odd.dropDuplicates(["doc_id"])
    one, many = ({(r["doc_id"], r["shard"], r["slot"]) for r in sharding.shard_report(whole.repartition(n)).collect()} for n in (1, 7))
    assert one == many
    counts = np.zeros((4, 4))
    for s in range(4000):
        for place, k in enumerate(sharding.fisher_yates(4, (1, s))):
            counts[place, k] += 1
    assert abs(counts - 1000).max() < 130


def test_sharding_any_names_and_rows_alike(spark, tmp_path, monkeypatch):
    names = "shard bucket slot __s __b __before own_hash place_in_bucket stripe place c0".split()
    rows = [(i, f"text {i}", *(f"{c}{i}" for c in names)) for i in range(50)]
    df = spark.createDataFrame(rows, ["doc_id", "text", *names])
    out = sharding.write_shards(df, str(tmp_path / "n"), shards=3)
    assert out.columns == [*df.columns, "shard_1", "bucket_1", "slot_1"]
    assert sorted(tuple(r)[: len(df.columns)] for r in out.collect()) == rows
    monkeypatch.setattr(sharding, "ALIKE_BYTES", 200)
    alike = spark.createDataFrame([(1, "the same row")] * 300 + [(k, "other") for k in range(2, 40)], "doc_id long, text string").repartition(3)
    got = sharding.write_shards(alike, str(tmp_path / "a"), shards=2).collect()
    assert Counter(r["doc_id"] for r in got)[1] == 300 and len({r["bucket"] for r in got if r["doc_id"] == 1}) > 1
    by = {}
    for r in got:
        by.setdefault(r["shard"], []).append(r["slot"])
    assert all(sorted(v) == list(range(len(v))) for v in by.values())


def test_schedule_beyond_four_billion_slots(spark):
    slots = [0, 1, 3_500_000_000, (1 << 32) + 1, (1 << 40) + 12345, 9_000_000_000_000]
    got = spark.createDataFrame([(s,) for s in slots], "slot long").select("slot", mixing.point(F.col("slot")).alias("p")).collect()
    assert {r["slot"]: r["p"] for r in got} == {s: s * mixing.STEP % (1 << 32) for s in slots}


def test_mixed_stream(odd, empty, spark, sf_dir):
    """The stream of slots holds what the report says, in the schedule's order."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for df, repeated in ((docs, set()), (odd, {3, None})):
        rows = mixing.mixed_stream(df, block=16).collect()
        order = [(r["slot"], r["at"]) for r in rows]
        assert order == sorted(order) and len(order) == len(set(order))
        given, taken = {r["doc_id"]: words(r["text"]) for r in df.select("doc_id", "text").collect()}, Counter()
        for r in rows:
            taken[r["doc_id"]] += r["words"]
            assert r["text"].split(" ") == given[r["doc_id"]][r["first"] : r["first"] + r["words"]] or r["doc_id"] in repeated
        want = {r["doc_id"]: r["taken"] for r in mixing.mix_report(df, block=16).collect() if r["doc_id"] not in repeated and r["taken"]}
        assert {k: v for k, v in taken.items() if k not in repeated} == want
        at = {}
        for r in rows:  # a block is filled from its start, without gaps
            assert r["at"] == at.get(r["slot"], 0)
            at[r["slot"]] = r["at"] + r["words"]
        assert len(set(at.values())) <= 1 + 2 * len({r["source"] for r in rows})
    assert mixing.mixed_stream(empty).count() == 0


def test_mixing_rows_of_one_id(spark, monkeypatch):
    """Rows of one id crowd one range of digests; parts sum them up to the same totals."""
    df = spark.createDataFrame([(7 if i % 3 == 0 else i, "w " * (i % 9), "s" if i % 2 else None) for i in range(900)], "doc_id long, text string, source string")
    monkeypatch.setattr(mixing, "_RUN", 16)
    rows = mixing.mix_report(df).collect()
    for src in ("s", None):
        mine = [r for r in rows if r["source"] == src]
        assert len(mine) == 450 and abs(sum(r["taken"] for r in mine) - mine[0]["target"]) <= 3
        assert all(r["taken"] <= 2 * r["size"] for r in mine)


def hf(text):
    from spark_perturb import _tokenizer_assets
    from tokenizers import Tokenizer

    t = hf.__dict__.setdefault("t", Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json")))
    t.encode_special_tokens = True
    return t.encode(text, add_special_tokens=False).ids


@pytest.mark.parametrize("text", ["", " ", "a", " a", "a ", "a  b", "a   b\n", "a \n b", "a\n b", "a\tb  \n\n c", "it's <|endoftext|> 12 34", "é ñ x  y", "x" * 90 + " y", "\n\n", "a   b", "don't  stop\r\n now"])
def test_token_ids(text):
    assert np.frombuffer(tokens.encode(text), "<u4").tolist() == hf(text)


def test_packing(odd, empty):
    got = packing.pack(odd, keep_ids=True).collect()
    docs = Counter()
    for r in odd_rows():
        docs[r[0], tuple(hf(r[1] or "") + [0])] += 1
    pieces = {}
    for g in got:
        ids = np.frombuffer(g["ids"], "<u4")
        assert len(ids) == g["length"] <= 2048 and zlib.crc32(g["ids"]) == g["ids_crc32"]
        pieces.setdefault(g["doc_id"], []).append(g)
    for doc, n in docs.items():
        mine = [g for g in pieces[doc[0]] if doc[1][g["start"] : g["start"] + g["length"]] == tuple(np.frombuffer(g["ids"], "<u4").tolist())]
        assert sum(g["length"] for g in mine) >= n * len(doc[1])
        if len(doc[1]) > 2048:
            assert sorted(g["length"] for g in mine)[1:] == [2048] * (len(mine) - 1)
    by = {}
    for g in got:
        by.setdefault(g["sequence_id"], []).append((g["offset"], g["length"]))
    for v in by.values():
        at = 0
        for o, n in sorted(v):
            assert o == at
            at += n
        assert at <= 2048
    assert len(by) <= sum(g["length"] for g in got) / 2048 + 2
    assert packing.pack(empty).count() == 0
    seq = packing.sequences(packing.pack(odd, keep_ids=True)).collect()
    assert sum(len(s["ids"]) for s in seq) == 4 * sum(g["length"] for g in got)


def test_best_two_fit_is_near_the_bound():
    rng = np.random.default_rng(1)
    lengths = np.clip(rng.lognormal(6, 1, 4000).astype(int), 1, 2048)
    bins, offsets = packing.best_two_fit(lengths)
    assert bins.min() == 0 and np.bincount(bins, lengths).max() <= 2048
    assert bins.max() + 1 <= np.ceil(lengths.sum() / 2048) * 1.01 + 1
    assert len(packing.best_two_fit(np.array([], int))[0]) == 0
    # 1200 + 700 leaves 148; 700 gives way to 500 + 340, which leaves 8
    bins, _ = packing.best_two_fit(np.array([1200, 700, 500, 340]))
    assert bins.tolist() == [0, 1, 0, 0]


def test_fuzzy_lexicon():
    def distance(a, b):
        row = list(range(len(b) + 1))
        for i, x in enumerate(a, 1):
            last, row[0] = row[0], i
            for j, y in enumerate(b, 1):
                last, row[j] = row[j], min(row[j] + 1, row[j - 1] + 1, last + (x != y))
        return row[-1]

    terms = ["scum", "idiot", "moron", "worthless", "disgusting"]
    lex = toxicity.FuzzyLexicon(terms)
    rng = random.Random(2)
    for _ in range(3000):
        w = list(rng.choice(terms))
        for _ in range(rng.randint(0, 3)):
            k = rng.randrange(len(w) + 1)
            rng.choice([lambda: w.insert(k, rng.choice("aeiost1")), lambda: w and w.pop(min(k, len(w) - 1)), lambda: w.__setitem__(min(k, len(w) - 1), "x")])()
        word = "".join(w)
        want = min(((d, t) for t in terms if (d := distance(word, t)) <= toxicity.reach(t)), default=None)
        got = lex.match(word)
        assert (got and (got[1], lex.terms[got[0]])) == want


def test_misspelled_short_term():
    s = toxicity.Scorer(toxicity.Model(["scum"], {("scum", 0): 9.0}, -3.0))
    for w in ("scumm", "scvm", "scm", "SCUM!"):
        assert s.score(f"you are {w} now") >= toxicity.THRESHOLD > s.score(f"you are x{w}y now")
    s = toxicity.Scorer(toxicity.Model(["scum"], {("scum", 0): 9.0, ("scum", 1): 0.0}, -3.0))
    assert s.score("the sum is small") == s.score("")  # clean documents hold near misses


def test_few_states_match_the_same(monkeypatch):
    terms, rng = ["scum", "idiot", "worthless"], random.Random(21)
    words = ["".join(rng.choice("scumidotwrhle") for _ in range(rng.randint(2, 9))) for _ in range(300)] + ["idlot", "worthles", "scm"]
    want = [toxicity.FuzzyLexicon(terms).match(w) for w in words]
    monkeypatch.setattr(toxicity.FuzzyLexicon, "MOST_STATES", 5)
    few = toxicity.FuzzyLexicon(terms)
    assert [few.match(w) for w in words] == want and any(want)


def test_held_out_toxic_documents(spark):
    """On the given labels: of held-out toxic documents nine in ten, of clean ones next to none."""
    d = "/root/testdata/sf0.1"
    marks = spark.read.parquet(f"{d}/labels.parquet")
    held = toxicity.toxicity_report(spark.read.parquet(f"{d}/documents.parquet"), marks).filter("held_out").join(marks, "doc_id").collect()
    toxic = [r for r in held if r["toxic"] == 1]
    assert sum(r["predicted"] for r in toxic) >= 0.9 * len(toxic) > 100
    assert sum(r["predicted"] for r in held if r["toxic"] == 0) <= 0.01 * len(held)


def test_toxic_score_by_hand():
    """The score is the logistic of the bias and the best weighted occurrence of each term."""
    m = toxicity.Model(["idiot", "scum"], {("idiot", 0): 4.0, ("scum", 0): 5.0}, -3.0)
    logistic = lambda x: 1 / (1 + np.exp(-x))
    far = " filler" * 30
    for text, total in (
        ("calm words", -3.0),
        ("an idiot here", 1.0),
        ("an idiot" + far + " idiot", 1.0),
        ("an idiot" + far + " scum", 6.0),
        ("idiot and scum", -3 + 1.25 * 9),
        ("she said idiot", -3 + 0.7 * 4),
        ('the "idiot" spoke', -3 + 0.35 * 4),
        ("an idoit" + far, -3.0),
        ("an idiat" + far, -3 + 0.5 * 4),
    ):
        assert abs(toxicity.Scorer(m).score(text) - logistic(total)) < 1e-9, text


def test_repeated_ids_keep_the_sample_bounded(spark, monkeypatch):
    docs = spark.createDataFrame([(i % 10, f"text {i}") for i in range(400)], "doc_id long, text string")
    marks = spark.createDataFrame([(i, i % 2, i % 2) for i in range(10)], "doc_id long, quality int, toxic int")
    kept = [i for i in range(10) if zlib.crc32(str(i).encode()) % 3 != 1]
    rows = toxicity.training_rows(docs, marks, "doc_id", "text").collect()
    assert len(rows) == len(kept) and {r["text"] for r in rows} == {min(f"text {j}" for j in range(i, 400, 10)) for i in kept}
    assert len(quality.fit(docs, marks).good) == sum(zlib.crc32(str(i).encode()) % 5 != 0 for i in range(10))
    for scored in (lambda d: toxicity.scores(d, toxicity.Model()), lambda d: quality.scores(d, quality.fit(docs, marks))):
        with pytest.raises(ValueError, match="score"):
            scored(docs.withColumn("score", F.lit(1)))


def test_quality_vote_by_loop():
    """The blocked vote against one neighbour at a time."""
    rng = random.Random(17)
    texts = [" ".join("".join(rng.choice("abcde") for _ in range(rng.randint(1, 8))) for _ in range(rng.randint(3, 80))) for _ in range(140)]
    texts = [t.upper() if k % 3 == 0 else t for k, t in enumerate(texts)]
    voter = quality.Voter(quality.feature_matrix(texts[:90]), np.array([k % 3 != 0 for k in range(90)], int))
    unit = lambda t: (lambda z: z / max(np.linalg.norm(z), 1e-9))((quality.features(t) - voter.mean) @ voter.axes)
    got = voter.votes([*texts[90:], "", None])
    for t, score in zip([*texts[90:], "", None], got, strict=True):
        sims = sorted(((float(unit(t) @ v), g) for v, g in zip(voter.vectors, voter.good, strict=True)), reverse=True)[: quality.NEIGHBOURS]
        weights = [np.exp(quality.SHARPNESS * (s - 1)) for s, _ in sims]
        assert abs(score - sum(w * g for w, (_, g) in zip(weights, sims, strict=True)) / sum(weights)) < 1e-3


def test_special_token_strings_are_text():
    """The vocabulary's JSON file at its default reads the string as one id; here it is ordinary text."""
    from spark_perturb import _tokenizer_assets
    from tokenizers import Tokenizer

    assert Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json")).encode("a <|endoftext|> b", add_special_tokens=False).ids == [64, 220, 50256, 275]
    assert tokens.count("a <|endoftext|> b") == 9


def test_quotation_weighs_less():
    m = toxicity.Model(["idiot"], {("idiot", 0): 6.0}, -3.0)
    s = toxicity.Scorer(m)
    assert s.score("you are an idiot now") > 0.9 > 0.7 > s.score('the "idiot" of the novel')
    assert s.score("you are an idi0t now") > s.score("you are a friend now")
    assert s.score("") == s.score("nothing here")


def test_toxicity(odd, empty, labels, spark):
    for docs in (odd, empty):
        r = toxicity.toxicity_report(docs, labels)
        assert r.count() == docs.count() and r.filter("score < 0 or score > 1 or score is null").count() == 0
        assert toxicity.drop_toxic(docs, labels).columns == docs.columns
    assert toxicity.toxicity_report(odd, labels.limit(0)).filter("predicted = 1").count() == 0
    rows = [(i, f"w{i} v{i * 7 % 13} " + ("vermin" if i % 4 == 0 else "flower") + f" z{i % 5}") for i in range(400)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    marks = spark.createDataFrame([(i, 1, int(i % 4 == 0)) for i, _ in rows], "doc_id long, quality int, toxic int")
    out = toxicity.toxicity_report(docs, marks).collect()
    assert all(r["predicted"] == int(r["doc_id"] % 4 == 0) for r in out) and {r["doc_id"] for r in out if r["held_out"]} == {i for i, _ in rows if zlib.crc32(str(i).encode()) % 3 == 1}


def test_rare_terms_are_judged(spark):
    passage = " ".join(f"filler{k}" for k in range(4100))  # more frequent than the term, each in one setting
    texts = {i: passage if i < 30 else f"p{i} vermin q{i}" if i < 50 else f"a{i} kind b{i}" for i in range(250)}
    docs = spark.createDataFrame(list(texts.items()), "doc_id long, text string").repartition(3)
    marks = spark.createDataFrame([(i, 1, int(i < 50)) for i in texts], "doc_id long, quality int, toxic int")
    fitted = toxicity.fit(docs, marks)
    assert fitted.terms == ["vermin"] and fitted.weights["vermin", 0] > 2.5


def test_quality(odd, empty, labels, spark):
    for docs, marks in ((odd, labels), (empty, labels), (odd, labels.limit(0))):
        r = quality.quality_report(docs, marks)
        assert r.count() == docs.count() and r.filter("score < 0 or score > 1 or score is null").count() == 0
    d = "/root/testdata/sf0.01"
    docs, marks = spark.read.parquet(f"{d}/documents.parquet"), spark.read.parquet(f"{d}/labels.parquet")
    held = quality.quality_report(docs, marks).join(marks, "doc_id").filter("held_out")
    assert held.filter("predicted = quality").count() >= 0.95 * held.count()


def test_latent_axes():
    """Subspace iteration spans what an exact eigensolver finds; fewer rows than dimensions, or none but zeros, do no harm."""
    rng = np.random.default_rng(2)
    x = (rng.normal(size=(700, 300)) * np.geomspace(5, 0.05, 300)).astype(np.float16)
    voter = quality.Voter(x, rng.integers(0, 2, 700))
    centred = x.astype(np.float64) - x.mean(axis=0, dtype=np.float64)
    exact = np.linalg.eigh(centred.T @ centred)[1][:, ::-1][:, : quality.DIMENSIONS]
    assert np.linalg.svd(exact.T @ voter.axes, compute_uv=False).min() > 0.999
    for few in (x[:3], np.zeros((1, 300), np.float32)):
        assert np.isfinite(quality.Voter(few, np.ones(len(few))).vectors).all()


def test_embeddings(spark):
    rng = np.random.default_rng(4)
    centres = rng.normal(size=(30, 16))
    vecs = [(centres[rng.integers(30)] + rng.normal(size=16) * s).tolist() for s in rng.choice([0.02, 0.15, 0.3], 260)]
    vecs += [vecs[0], vecs[0], [2 * x for x in vecs[1]], None, [], [0.0] * 16, [float("nan")] * 16, [1.0, None], [1.0, 2.0], [2.0, 4.0], [float("inf")] * 16]
    rows = [(i, v, i % 3) for i, v in enumerate(vecs)] + [(7, vecs[7], 0), (None, vecs[9], 1)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>, label int")
    got = embed_dedup.embedding_report(df).collect()
    ok = {i: np.array(v, float) / np.linalg.norm(v) for i, v, _ in rows if i is not None and v and None not in v and np.isfinite(v).all() and np.linalg.norm(v) > 0}
    link = lambda a, b: a in ok and b in ok and len(ok[a]) == len(ok[b]) and float(ok[a] @ ok[b]) >= 0.95
    comp = components(list(range(len(vecs))), link)
    assert len(got) == len(rows)
    for r in got:
        if r["vec_id"] is not None and not link(r["vec_id"], 7):
            assert r["n_links"] == sum(link(r["vec_id"], b) for b in comp if b != r["vec_id"]), r
        if r["vec_id"] is not None:
            assert r["component_id"] == comp[r["vec_id"]] and r["kept"] == (r["vec_id"] == r["component_id"])
    assert embed_dedup.embedding_report(df.limit(0)).count() == 0
    assert {r["vec_id"] for r in embed_dedup.drop_near_vectors(df).collect()} - {None} == set(comp.values())


def test_split_cells_keep_all_links(spark, monkeypatch):
    """One dense component over many parts and blocks."""
    monkeypatch.setattr(embed_dedup, "HOME_CHUNK", 16)
    monkeypatch.setattr(embed_dedup, "BLOCK", 32)
    rng = np.random.default_rng(9)
    a, b = np.linalg.qr(rng.normal(size=(8, 2)))[0].T
    rows = [(i, (np.cos(i / 40) * a + np.sin(i / 40) * b).tolist()) for i in rng.permutation(200).tolist()]
    got = embed_dedup.embedding_report(spark.createDataFrame(rows, "vec_id long, embedding array<double>")).collect()
    v = dict(rows)
    assert {r["component_id"] for r in got} == {0}
    assert all(r["n_links"] == sum(np.dot(v[r["vec_id"]], x) >= 0.95 for k, x in rows if k != r["vec_id"]) for r in got)


def test_warc(spark, tmp_path):
    tricky = "<p>\r\n\r\nWARC/1.1\r\nWARC-Type: response\r\n\r\n</p>\0"
    rows = [(1, "http://a", "x"), (2, "http://b", "x"), (3, None, None), (4, "u v\n", ""), (5, "http://c", tricky), (6, "http://c", "y" * 300000), (6, "http://c", "y" * 300000), (None, "n", "é"), (7, "http://d", "x\r"), (8, "http://d", "\r\r\n\r")]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string").repartition(2)
    got = warc.warc_report(pages).collect()
    assert len(got) == len(rows)
    import base64

    for r in got:
        bodies = [(h or "") for p, _, h in rows if p == r["page_id"]]
        assert (r["payload_bytes"], r["payload_digest"]) in {(len(b.encode()), base64.b32encode(hashlib.sha1(b.encode()).digest()).decode()) for b in bodies}
    kinds = Counter((r["page_id"], r["record_type"], r["refers_to"]) for r in got)
    assert kinds == Counter([(1, "revisit", 2), (2, "response", None), (3, "revisit", 4), (4, "response", None), (5, "response", None), (6, "response", None), (6, "revisit", 6), (None, "response", None), (7, "response", None), (8, "response", None)])
    assert {r["record_type"] for r in warc.warc_report(pages, min_bytes=1 << 20).collect()} == {"response"}
    assert warc.warc_report(pages.limit(0)).count() == 0
    warc.write_archives(pages, str(tmp_path / "w"))
    nested = warc.assemble(warc.read_archives(spark, str(tmp_path / "w")))
    assert nested.count() == len(rows) and nested.filter("size(request) = 1 and size(metadata) = 1").count() == len(rows)
    assert {bytes(r["body"]).decode() for r in nested.filter("kind = 'response'").collect()} == {(h or "") for _, _, h in rows}


def test_warc_bodies_with_line_ends():
    """Bodies that are, begin or end with line ends; archives of several records; broken ones are refused."""
    bodies = [b"", b"\r\n", b"\r\n\r\n", b"x\r\n", b"\r\nx", b"\r", b"\n", b"x\r", b"WARC/1.1\r\nContent-Length: 3\r\n\r\nabc\r\n\r\n", b"a\r\n\r\nb\r\n\r\n\r\n"]
    data = b"".join(b"WARC/1.1\r\nWARC-Type: response\r\nWARC-Record-ID: <%d>\r\nContent-Length: %d\r\n\r\n%b\r\n\r\n" % (k, len(b), b) for k, b in enumerate(bodies))
    got = list(warc.parse(data))
    assert [r[6] for r in got] == bodies and [r[0] for r in got] == [f"<{k}>" for k in range(len(bodies))]
    for broken in (data[:-30], b"nonsense\r\n", b"WARC/1.1\r\nContent-Length: 2\r\n\r\nabc\r\n\r\n"):
        with pytest.raises(ValueError):
            list(warc.parse(broken))


def test_warc_few_large_pages(spark, tmp_path):
    """Thirty pages of ten megabytes: archives of 300 MB, of which a reader holds one record at a time."""
    pages = spark.range(30).select(F.col("id").alias("page_id"), F.lit("http://h").alias("url"), F.concat(F.col("id").cast("string"), F.repeat(F.lit("<p>long</p>\r\n"), 800_000)).alias("html")).coalesce(1)
    warc.write_archives(pages, str(tmp_path / "w"))
    got = warc.read_archives(spark, str(tmp_path / "w"), bodies=()).filter("kind = 'response'").select("body_bytes", "body_sha1", "payload_digest", "body").collect()
    assert len(got) == 30 and sum(r["body_bytes"] for r in got) > 300_000_000 and all(r["payload_digest"] == f"sha1:{r['body_sha1']}" and r["body"] is None for r in got)


def test_token_counts(odd, empty):
    rng = random.Random(8)
    for text in ("", "a", "word " * 300 + "end", "x" * 3000, "a  b \n c " * 200):
        tree, plain = token_counts.CountTree(text, leaf_chars=64), text
        for _ in range(25):
            a = rng.randint(0, len(plain))
            b = min(len(plain), a + rng.choice([0, 1, 5, 200]))
            new = rng.choice(["", " ", "q", " new words ", "\n\n", "  two", "long " * 60])
            tree.edit(a, b, new)
            plain = plain[:a] + new + plain[b:]
            assert tree.text() == plain and tree.total == tokens.count(plain) and tree.length == len(plain)
            assert tree.prefix(len(tree.leaves)) == tree.total or len(tree.leaves) == tree.width
    big = token_counts.CountTree("some plain words " * 5000)
    first = big.encoded_chars
    big.edit(40000, 40010, "changed")
    assert big.encoded_chars - first < 3 * token_counts.LEAF_CHARS
    got = token_counts.counts(odd).collect()
    want = Counter((r[0], len(hf(r[1] or "")), len(hf(token_counts.edited(r[1] or "")))) for r in odd_rows())
    assert Counter((r["doc_id"], r["n_tokens"], r["n_tokens_edited"]) for r in got) == want
    assert token_counts.counts(empty).count() == 0
    assert token_counts.total_tokens(odd).first()["tokens"] == sum(k[1] * n for k, n in want.items())


def test_pipeline(spark, odd, empty, sf_dir, tmp_path):
    import corpus_pipeline as cp

    def stages(docs, d):
        for k, (_, f) in enumerate(cp.STAGES):
            out = f(spark, docs, d)
            path = str(tmp_path / f"{uuid.uuid4().hex}-{k}")
            out.write.parquet(path)
            if k < len(cp.STAGES) - 1:
                assert out.columns == docs.columns
            docs = spark.read.parquet(path)
        return docs

    for docs in (odd, empty):
        assert stages(docs, sf_dir).columns == ["doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset"]
    got = cp.run(spark, sf_dir)
    whole = stages(spark.read.parquet(f"{sf_dir}/documents.parquet"), sf_dir)
    key = ["doc_id", "piece", "start", "length", "ids_crc32"]
    assert got.count() > 0 and got.select(key).exceptAll(whole.select(key)).count() == 0
    survivors = got.select("doc_id").distinct()
    report = exact_dedup.dedup_report(spark.read.parquet(f"{sf_dir}/documents.parquet"))
    assert survivors.join(report.filter("not kept"), "doc_id", "left_semi").count() == 0
    assert F is not None


def test_near_copies_are_proposed_by_fingerprints(spark, monkeypatch):
    """BK-trees over fingerprints find what is within three bits without the groups of common shingles; texts decide."""
    from spark_perturb.llm import near_copies

    words = [f"w{k}" for k in range(400)]
    base = " ".join(words)
    near = next(t for k in range(400) if 0 < (simhash.fingerprint(base.encode(), 5) ^ simhash.fingerprint((t := " ".join([*words[:k], "other", *words[k + 1 :]])).encode(), 5)).bit_count() <= 3)
    docs = spark.createDataFrame([(7, base), (3, near), (5, base.upper()), (9, " ".join(words[::-1])), (1, ""), (2, " ")], "doc_id long, text string")
    want = {(3, 7), (3, 5), (5, 7), (1, 2)}
    whole = {(r["a"], r["b"]) for r in near_copies.near_edges(docs).collect()}
    own = near_copies.paired
    monkeypatch.setattr(near_copies, "paired", lambda rows, most: own(rows.filter("false"), most))
    alone = {(r["a"], r["b"]) for r in near_copies.near_edges(docs).collect()}
    assert alone and alone <= whole == want and {7, 5, 2} == {b for _, b in alone}
    assert sorted(r["doc_id"] for r in near_copies.drop_near_copies(docs).collect()) == [1, 3, 9]
