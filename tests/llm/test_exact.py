"""Operators with exact results against brute force."""

import collections
import hashlib
import random
import re
import zlib

import numpy as np
import pytest
import xxhash
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from flowdiag.llm import ann, common, graph, linededup, mixing, packing, rules, simhash

WORD = re.compile(r"[^\x20\x09-\x0D]+")


def tokenizer_file():
    from flowdiag import _tokenizer_assets

    return _tokenizer_assets.path("word_bpe_49k.json")


# ---- packing -----------------------------------------------------------------------------------


def test_word_ids_equal_whole_text_ids(spark, sf):
    import pyarrow as pa
    from tokenizers import Tokenizer

    odd = ["á á <|endoftext|> x<|startoftext|>y", "ΣΑΣ it's We'LL don't x y  z\u0085q", "\x1c \x1f a\x1cb", "İ ﬁ 한국 1234 ½", "", "  lead", "x.y,z!? á. b.́"]
    texts = odd + [r["text"] for r in common.table(spark, sf, "documents").limit(150).collect()]
    whole = Tokenizer.from_file(tokenizer_file()).encode_batch(texts, add_special_tokens=False)
    words = packing.WordIds(tokenizer_file(), most=5000)  # small, so that it is emptied on the way
    for i in range(0, len(texts), 20):
        for text, ids, got in zip(texts[i : i + 20], whole[i : i + 20], words.ids(pa.array(texts[i : i + 20]))):
            assert ids.ids == got.tolist(), text[:80]


def test_vocabularies_that_cross_words_are_refused(tmp_path):
    from tokenizers import Tokenizer, models, pre_tokenizers

    cased = Tokenizer(models.WordLevel({"<|endoftext|>": 0, "One": 1, "?": 2}, unk_token="?"))
    cased.pre_tokenizer = pre_tokenizers.WhitespaceSplit()
    cased.save(f"{tmp_path}/cased.json")
    with pytest.raises(ValueError):
        packing.WordIds(f"{tmp_path}/cased.json")


def test_packing_round_trip(spark, sf):
    from tokenizers import Tokenizer

    docs = common.table(spark, sf, "documents")
    rows = packing.pack(docs.repartition(3), tokenizer_file()).collect()
    tk, ids = Tokenizer.from_file(tokenizer_file()), {}
    texts = docs.collect()
    for r, e in zip(texts, tk.encode_batch([r["text"] or "" for r in texts], add_special_tokens=False)):
        ids[r["doc_id"]] = np.array([*e.ids, 1], "<u4")
    by_doc, by_seq = collections.defaultdict(list), collections.defaultdict(list)
    for r in rows:
        by_doc[r["doc_id"]].append(r)
        by_seq[r["sequence_id"]].append(r)
        piece = ids[r["doc_id"]][r["start"] : r["start"] + r["length"]]
        assert len(piece) == r["length"] and zlib.crc32(piece.tobytes()) == r["ids_crc32"] and r["doc_tokens"] == len(ids[r["doc_id"]])
    assert by_doc.keys() == ids.keys()
    for d, pieces in by_doc.items():
        at = 0
        for p in sorted(pieces, key=lambda p: p["start"]):
            assert p["start"] == at
            at += p["length"]
        assert at == len(ids[d])
    total = 0
    for pieces in by_seq.values():
        at = 0
        for p in sorted(pieces, key=lambda p: p["offset"]):
            assert p["offset"] == at
            at += p["length"]
        assert at <= 2048
        total += 2048 - at
    assert total < 0.03 * sum(map(len, ids.values()))


@settings(max_examples=60, deadline=None)
@given(st.lists(st.integers(1, 100), min_size=1, max_size=60))
def test_differencing_packs_everything(sizes):
    groups = packing.windows(sizes, 100)
    assert sorted(i for g in groups for i in g) == list(range(len(sizes)))
    assert all(sum(sizes[i] for i in g) <= 100 for g in groups)


def test_differencing_balances():
    r = random.Random(3)
    sizes = [r.randint(1, 256) for _ in range(500)]
    loads = [sum(sizes[i] for i in g) for g in packing.difference(sizes, 20)]
    assert max(loads) - min(loads) <= 4


# ---- mixing ------------------------------------------------------------------------------------


def plain_targets(sizes):
    names = sorted(sizes, key=lambda s: (s is None, s or ""))
    weight = {s: (5, 2, 1)[i % 3] for i, s in enumerate(names)}
    total, open_, out = 1.5 * sum(sizes.values()), set(names), {}
    while open_:
        level = (total - sum(out.values())) / sum(weight[s] for s in open_)
        over = {s for s in open_ if weight[s] * level > 2 * sizes[s]}
        if not over:
            out |= {s: weight[s] * level for s in open_}
            break
        out |= {s: 2.0 * sizes[s] for s in over}
        open_ -= over
    return out


def test_mix_follows_targets(spark, sf):
    docs = common.table(spark, sf, "documents").withColumn("source", F.when(F.col("doc_id") % 3 == 0, "hot").when(F.col("doc_id") % 11 == 0, None).otherwise(F.col("source")))
    rows = mixing.mix(docs).collect()
    sizes, taken, largest = collections.Counter(), collections.Counter(), collections.Counter()
    texts = {r["doc_id"]: r["text"] for r in docs.collect()}
    for r in rows:
        assert r["size"] == len(WORD.findall(texts[r["doc_id"]] or "")) and 0 <= r["copies"] <= 2
        sizes[r["source"]] += r["size"]
        taken[r["source"]] += r["copies"] * r["size"]
        largest[r["source"]] = max(largest[r["source"]], r["size"])
    want = plain_targets(sizes)
    for r in rows:
        assert r["source_size"] == sizes[r["source"]] and r["target"] == pytest.approx(want[r["source"]], rel=1e-9)
    for s, goal in want.items():
        assert abs(taken[s] - goal) <= largest[s]
    again = mixing.mix(docs.repartition(5)).collect()
    assert {(r["doc_id"], r["copies"]) for r in rows} == {(r["doc_id"], r["copies"]) for r in again}


def test_mix_with_unequal_weights(spark):
    docs = spark.createDataFrame([(i, "w " * 10, "s" + str(i % 2), 1.0 + 3 * (i % 4 == 0)) for i in range(4000)], "doc_id long, text string, source string, wish double")
    rows = mixing.mix(docs, weight="wish", total=0.5).collect()
    mean = lambda heavy: np.mean([r["copies"] for r in rows if (r["doc_id"] % 4 == 0) == heavy and r["source"] == "s0"])
    assert mean(True) > 1.5 * mean(False) > 0


def test_mixed_stage_repeats_documents(spark, sf):
    docs = common.table(spark, sf, "documents")
    want = {r["doc_id"]: r["copies"] for r in mixing.mix(docs).collect() if r["copies"]}
    got = collections.Counter(r["doc_id"] for r in mixing.keep_mixed(docs).collect())
    assert got == want


# ---- line dedup --------------------------------------------------------------------------------


def plain_lines(docs, min_docs=5):
    low = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
    key = lambda line: line.strip(" \t\n\x0b\x0c\r").translate(low)
    held = collections.defaultdict(set)
    for d, text in docs:
        for line in (text or "").split("\n"):
            if len(key(line)) >= 40:
                held[key(line)].add(d)
    gone = lambda d, line: len(held.get(key(line), ())) >= min_docs and d < max(held[key(line)])
    out = {}
    for d, text in docs:
        lines = (text or "").split("\n")
        kept = [x for x in lines if not gone(d, x)]
        out[d] = (len(lines), len(lines) - len(kept), hashlib.sha256("\n".join(kept).encode()).hexdigest())
    return out


def line_docs():
    r = random.Random(5)
    pool = [f"Passage {i} " + "shared words all over the place again " * 2 for i in range(30)]
    short = ["short line", "", "  ", "x" * 39, "  " + "y" * 39 + "  "]
    docs = []
    for d in range(120):
        lines = [r.choice(pool) if r.random() < 0.4 else r.choice(short) if r.random() < 0.3 else f"own line {r.random()} of document {d} long enough to be a key" for _ in range(r.randint(1, 12))]
        lines = [x.upper() if r.random() < 0.2 else "\t" + x + " \r" if r.random() < 0.2 else x for x in lines]
        docs.append((d, "\n".join(lines)))
    return [*docs, (500, None), (501, ""), (502, "\n\n"), (503, "Z" * 40 + "\n" + "Z" * 40)]


def rows_of(df):
    return {r["doc_id"]: (r["n_lines"], r["n_dropped"], r["kept_sha256"]) for r in df.collect()}


def test_lines_match_brute_force(spark):
    docs = line_docs()
    want = plain_lines(docs)
    assert rows_of(linededup.digest(spark.createDataFrame(docs, "doc_id long, text string"))) == want
    assert sum(w[1] for w in want.values()) > 50


def test_index_is_reversible(spark):
    docs = line_docs()
    frame = lambda some: spark.createDataFrame(some, "doc_id long, text string")
    half, rest = docs[:70], docs[70:]
    digest = lambda some, index: rows_of(linededup.trim(common.texts(frame(some)), index).select("doc_id", "n_lines", "n_dropped", F.sha2("kept_text", 256).alias("kept_sha256")))
    index = linededup.LineIndex.build(frame(half))
    assert digest(half, index) == plain_lines(half)
    grown = index.insert(frame(rest))
    assert digest(docs, grown) == plain_lines(docs)
    back = grown.delete(frame(rest))
    assert digest(half, back) == plain_lines(half)
    assert sorted(map(tuple, back.frequent.collect())) == sorted(map(tuple, index.frequent.collect()))


@settings(max_examples=30, deadline=None)
@given(st.sets(st.integers(-(2**63), 2**63 - 1), min_size=1, max_size=400))
def test_cuckoo_never_forgets(keys):
    keys = np.array(sorted(keys), np.int64)
    box = linededup.Cuckoo.load(linededup.Cuckoo.of(keys).dump())
    assert box.contains(keys).all()
    box.delete(keys[::2])
    assert box.contains(keys[1::2]).all()
    box.delete(keys[1::2])
    assert not box.table.any()


def test_cuckoo_false_positives_are_rare():
    r = np.random.default_rng(2)
    box = linededup.Cuckoo.of(r.integers(-(2**63), 2**63 - 1, 20_000))
    assert box.contains(r.integers(-(2**63), 2**63 - 1, 100_000)).mean() < 0.001


def test_posting_by_exact_table_when_filters_are_too_large(spark, monkeypatch):
    monkeypatch.setattr(linededup, "BROADCAST_BYTES", 0)
    docs = line_docs()
    assert rows_of(linededup.digest(spark.createDataFrame(docs, "doc_id long, text string"))) == plain_lines(docs)


# ---- quality rules -----------------------------------------------------------------------------


def plain_measures(text):
    words = WORD.findall(text)
    spots = collections.defaultdict(list)
    for i in range(len(words) - 7):
        spots[tuple(words[i : i + 8])].append(i)
    covered = {i + k for at in spots.values() if len(at) > 1 for i in at for k in range(8)}
    seen, dup = set(), 0
    for line in text.split("\n"):
        if WORD.search(line):
            dup += line in seen
            seen.add(line)
    return len(words), sum(map(len, words)), sum(c in "#*$%&|<>" for c in text), dup, len(covered)


def test_measures_match_brute_force(spark):
    r = random.Random(8)
    texts = ["", " ", "a b c d e f g h", "a b c d e f g h " * 2, "a " * 30, "x\ny\nx\n\n\n x\nx", "#*$ %&|<> éè", "a b c d e f g h i a b c d e f g h j a b c d e f g h"]
    texts += ["".join(r.choice(["a ", "b ", "c\n", "d\t", "long words here and there again and again ok ", "# ", "ß "]) for _ in range(r.randint(1, 80))) for _ in range(200)]
    rows = rules.verdicts(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")).collect()
    for row in rows:
        n, *rest = plain_measures(texts[row["doc_id"]])
        assert (row["n_words"], row["word_chars"], row["n_symbols"], row["n_dup_lines"], row["n_repeat_words"]) == (n, *rest)
        assert row["base_failed"] == (n < 20 or 100 * rest[3] > 30 * n)
        assert not (row["base_failed"] and row["kept"])


def test_order_changes_no_verdict(spark, sf):
    docs = common.table(spark, sf, "documents")
    verdict = lambda order: {r["doc_id"]: r["kept"] for r in rules.judge(docs, order=order).select("doc_id", "kept").collect()}
    every = list(rules.BASE + rules.RULES)
    a, b = verdict(every), verdict(every[::-1])
    assert a == b and {r["doc_id"] for r in rules.keep_good(docs).collect()} == {d for d, k in a.items() if k}


def test_cascade_prefers_rejections_per_cost(spark, sf):
    plan = rules.plan_cascade(common.table(spark, sf, "documents"))
    assert [x["gain"] for x in plan] == sorted((x["gain"] for x in plan), reverse=True) and len(plan) == len(rules.BASE + rules.RULES)


def test_clean_documents_stay(spark, sf):
    rows = rules.verdicts(common.table(spark, sf, "documents")).join(common.table(spark, sf, "labels"), "doc_id").where("quality = 1 and not base_failed").collect()
    assert np.mean([r["kept"] for r in rows]) == 1.0


# ---- SimHash -----------------------------------------------------------------------------------


def plain_fingerprint(text):
    words = WORD.findall("".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in text or ""))
    hashes = [xxhash.xxh64_intdigest(" ".join(words[i : i + 4]).encode(), 42) for i in range(max(1, len(words) - 3))] if words else []
    return sum(1 << b for b in range(64) if hashes and 2 * sum(h >> b & 1 for h in hashes) > len(hashes))


def plain_components(n, pairs):
    parent = list(range(n))

    def find(x):
        while parent[x] != x:
            parent[x] = parent[parent[x]]
            x = parent[x]
        return x

    for a, b in pairs:
        a, b = find(a), find(b)
        parent[max(a, b)] = min(a, b)
    return [find(i) for i in range(n)]


def test_simhash_matches_brute_force(spark, sf):
    docs = common.table(spark, sf, "documents")
    rows = sorted(docs.select("doc_id", "text").collect())
    fps = np.array([plain_fingerprint(r["text"]) for r in rows], np.uint64)
    pairs = [(i, int(j) + i + 1) for i in range(len(fps)) for j in np.flatnonzero(np.bitwise_count(fps[i] ^ fps[i + 1 :]) <= 4)]
    roots = plain_components(len(fps), pairs)
    got = {r["doc_id"]: (int(r["fingerprint"], 16), r["component_id"]) for r in simhash.digest(docs).collect()}
    assert got == {r["doc_id"]: (int(f), rows[c]["doc_id"]) for r, f, c in zip(rows, fps, roots)}
    assert len(set(roots)) < len(rows)


def crowded(n, seed):
    r = np.random.default_rng(seed)
    centres = r.integers(0, 2**63, 6, dtype=np.uint64)
    out = set()
    for _ in range(n):
        f = int(centres[r.integers(6)])
        for b in r.choice(64, r.integers(0, 7), replace=False):
            f ^= 1 << int(b)
        out.add(f)
    return np.array(sorted(out), np.uint64)


def test_buckets_lose_no_link(spark):
    fps = crowded(1500, 4)
    pairs = [(i, int(j) + i + 1) for i in range(len(fps)) for j in np.flatnonzero(np.bitwise_count(fps[i] ^ fps[i + 1 :]) <= 4)]
    roots = plain_components(len(fps), pairs)
    signed = fps.view(np.int64)
    frame = spark.createDataFrame([(int(f),) for f in signed], "fp long")
    named = {r["node"]: r["root"] for r in graph.components(simhash.links(frame, 4)).collect()}
    classes = collections.defaultdict(set)
    for f, c in zip(signed.tolist(), roots):
        classes[c].add(f)
    for members in classes.values():
        assert {named.get(f, f) for f in members} == {min(members)}


def test_pivot_table_discards_only_far_pairs():
    fps = crowded(400, 9).view(np.int64)
    a, b = simhash.near_pairs(np.zeros(len(fps), np.int64), fps, 4, simhash.pivots())
    got = {tuple(sorted(p)) for p in zip(a.tolist(), b.tolist())}
    u = fps.view(np.uint64)
    assert got == {(i, int(j) + i + 1) for i in range(len(u)) for j in np.flatnonzero(np.bitwise_count(u[i] ^ u[i + 1 :]) <= 4)}


def test_components_of_chains_and_stars(spark):
    r = random.Random(6)
    edges = [(i, i + 1) for i in range(60)] + [(1000, 1001 + i) for i in range(60)] + [(r.randint(2000, 2200), r.randint(2000, 2200)) for _ in range(120)] + [(5, 5)]
    got = {x["node"]: x["root"] for x in graph.components(spark.createDataFrame(edges, "a long, b long")).collect()}
    roots = plain_components(2201, edges)
    assert got == {i: c for i, c in enumerate(roots) if i != c}


# ---- nearest neighbours ------------------------------------------------------------------------


def test_recall_and_scores(spark):
    df = common.table(spark, "/root/testdata/sf0.1", "embeddings")
    rows = df.orderBy("vec_id").collect()
    ids, x = np.array([r["vec_id"] for r in rows]), np.array([r["embedding"] for r in rows], float)
    got = collections.defaultdict(list)
    for r in sorted(ann.digest(df).collect(), key=lambda r: (r["query_id"], r["rank"])):
        got[r["query_id"]].append((r["vec_id"], r["score"]))
    assert set(got) == {int(i) for i in ids if i % 100 == 0}
    hits = 0
    for q, found in got.items():
        d = np.sqrt(((x - x[ids == q]) ** 2).sum(1))
        order = [int(i) for i in ids[np.lexsort((ids, d))] if i != q][:10]
        hits += len(set(order) & {v for v, _ in found})
        assert len(found) == 10 and all(s == pytest.approx(d[ids == v][0], rel=1e-12) for v, s in found)
        assert [v for v, _ in found] == [v for _, v in sorted((s, v) for v, s in found)]
    assert hits >= 0.9 * 10 * len(got)


def test_parts_are_balanced():
    r = np.random.default_rng(3)
    x = r.normal(0, 1, (1200, 16)) + np.repeat(r.normal(0, 4, (6, 16)), 200, 0)
    g = ann.neighbour_graph(x, 8)
    label = ann.balanced_parts(x, g, 6)
    assert np.bincount(label, minlength=6).max() <= 1.1 * 200 + 1
    assert (label[g] == label[:, None]).mean() > 0.9


def test_copies_beyond_a_block(spark):
    vectors = spark.createDataFrame([(i, [1.0, 2.0]) for i in range(300)] + [(1000, [5.0, 5.0])], "vec_id long, v array<double>")
    out = ann.search(vectors, vectors.where("vec_id in (0, 1000)"), ann.Index(None, 1, 1), 10, block=50).collect()
    assert [r["vec_id"] for r in sorted(out) if r["query_id"] == 0] == list(range(1, 11))
    assert [r["vec_id"] for r in sorted(out) if r["query_id"] == 1000] == list(range(10))
