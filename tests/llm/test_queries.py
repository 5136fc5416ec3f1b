"""Contract queries against plain versions, and operators on odd and empty tables."""

import collections
import hashlib
import math
import re
import zlib

import numpy as np
import pytest
from pyspark.sql import functions as F

from snaplane.llm import bpe, hnsw, langid, maxent, media, mixing, ngram_join, quality, queries, sharding, toxicity
from snaplane.llm.training import fold
from tests.llm.conftest import ODD, fold_of

Q = queries.queries()


@pytest.fixture(scope="module")
def docs(llm, small):
    return {r["doc_id"]: r for r in queries.table(llm, small, "documents").collect()}


def by_id(df, key="doc_id"):
    return {r[key]: r for r in df.collect()}


def words(text):
    return re.findall(r"[^\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m[0].lower(), text or ""))


def test_ten_queries():
    assert [n.split("_")[0] for n in Q] == [f"op{k}" for k in range(1, 11)]


def test_op1(llm, small, docs):
    got = by_id(Q["op1_media"](llm, small))
    assert got.keys() == docs.keys()
    for k, r in got.items():
        text = (docs[k]["text"] or "").encode()
        payload = text + b"\xff" * (max(576, -(-len(text) // 576) * 576) - len(text))
        assert (r["n_bytes"], r["payload_bytes"]) == (len(text), len(payload))
        assert r["payload_sha256"] == hashlib.sha256(payload).hexdigest() and r["tail_crc32"] == zlib.crc32(payload[-32:])
        assert r["media_sha256"] == hashlib.sha256(media.mux(payload)).hexdigest() and r["continuity_errors"] == 0


def groups_by_brute_force(texts, k, num, den):
    sets = {}
    for i, t in texts:
        w = words(t)
        sets[i] = {tuple(w[a : a + k]) for a in range(len(w) - k + 1)} if len(w) >= k else ({tuple(w)} if w else set())
    ids = sorted(sets)
    parent = {i: i for i in ids}

    def root(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for a in ids:
        for b in ids:
            if a < b and sets[a] and sets[b]:
                both = len(sets[a] & sets[b])
                if den * both >= num * len(sets[a] | sets[b]):
                    x, y = root(a), root(b)
                    parent[max(x, y)] = min(x, y)
    return {i: (len(sets[i]), root(i)) for i in ids}


@pytest.mark.parametrize(("k", "num", "den"), [(3, 90, 100), (5, 80, 100)])
def test_op2(llm, small, docs, k, num, den):
    got = by_id(ngram_join.ngram_components(llm, queries.table(llm, small, "documents"), k, num, den))
    want = groups_by_brute_force([(i, r["text"]) for i, r in docs.items()], k, num, den)
    assert {i: (r["n_shingles"], r["component_id"]) for i, r in got.items()} == want


def test_op2_equals_sql(llm, oracle_dir):
    import duckdb

    con = duckdb.connect()
    con.execute(f"CREATE VIEW documents AS SELECT * FROM '{oracle_dir}/documents.parquet'")
    want = sorted(con.execute(queries.oracle_sql()["op2_ngram_join"]).fetchall())
    assert sorted((r["doc_id"], r["n_shingles"], r["component_id"]) for r in Q["op2_ngram_join"](llm, oracle_dir).collect()) == want


def test_op2_large_groups_and_chains(llm):
    base = [f"w{i}" for i in range(60)]
    rows = []
    for i in range(150):  # near copies of one text, and of each other's neighbours
        w = list(base)
        w[i % 60] = f"z{i}"
        rows.append((i, " ".join(w)))
    chain = [f"c{i}" for i in range(80)]
    for i in range(12):
        rows.append((1000 + i, " ".join(chain)))
        chain[i * 6] = f"d{i}"
    rows += [(2000 + i, "same same same text here") for i in range(70)] + [(3000 + i, " ".join(base[:30]) + f" u{i} " * 40) for i in range(40)]
    docs = llm.createDataFrame(rows, "doc_id long, text string")
    got = by_id(ngram_join.ngram_components(llm, docs, 3, 90, 100))
    want = groups_by_brute_force(rows, 3, 90, 100)
    assert {i: (r["n_shingles"], r["component_id"]) for i, r in got.items()} == want


def test_op3_and_op6(llm, small, docs):
    for name, column, folds, held in (("op3_quality", "quality", 5, 0), ("op6_toxicity", "toxic", 4, 2)):
        rows = Q[name](llm, small).collect()
        assert len(rows) == len(docs)
        for r in rows:
            assert r["held_out"] == (fold_of(r["doc_id"], folds) == held) and 0 <= r["score"] <= 1 and r["predicted"] == int(r["score"] >= 0.3)


def test_accuracy_on_held_out_rows(llm, oracle_dir):
    labels = by_id(queries.table(llm, oracle_dir, "labels"))
    quality_rows = [r for r in Q["op3_quality"](llm, oracle_dir).collect() if r["held_out"] and r["doc_id"] in labels]
    assert np.mean([r["predicted"] == labels[r["doc_id"]]["quality"] for r in quality_rows]) > 0.9
    toxic_rows = [r for r in Q["op6_toxicity"](llm, oracle_dir).collect() if r["held_out"] and r["doc_id"] in labels]
    clean = [r["predicted"] for r in toxic_rows if labels[r["doc_id"]]["toxic"] == 0]
    caught = [r["predicted"] for r in toxic_rows if labels[r["doc_id"]]["toxic"] == 1]
    print("toxic held out, caught", len(caught), sum(caught))
    assert np.mean(clean) < 0.05 and np.mean(caught) >= 0.6
    langs = by_id(queries.table(llm, oracle_dir, "documents"))
    found = [r for r in Q["op7_language"](llm, oracle_dir).collect() if r["held_out"]]
    assert np.mean([r["lang_pred"] == langs[r["doc_id"]]["lang"] for r in found]) > 0.97


def test_op4(llm, small, docs):
    from tokenizers import Tokenizer

    ref = Tokenizer.from_file(queries.vocabulary())
    for k, r in by_id(Q["op4_bpe"](llm, small)).items():
        ids = ref.encode(docs[k]["text"] or "", add_special_tokens=False).ids
        assert r["n_tokens"] == len(ids) and r["ids_sha256"] == hashlib.sha256(",".join(map(str, ids)).encode()).hexdigest()
        assert r["decoded_sha256"] == hashlib.sha256(ref.decode(ids, skip_special_tokens=False).encode()).hexdigest()


def test_op4_parts(llm, odd):
    path = queries.vocabulary()
    back = sorted((r["doc_id"], r["text"]) for r in bpe.decode_documents(bpe.encode_documents(odd, path), path).collect())
    assert back == sorted((i, t or "") for i, t, *_ in ODD)


def test_op5(llm, oracle_dir):
    rows = by_id(queries.table(llm, oracle_dir, "embeddings"), "vec_id")
    ids = sorted(rows)
    x = np.array([rows[i]["embedding"] for i in ids], float)
    got = collections.defaultdict(list)
    for r in sorted(Q["op5_neighbours"](llm, oracle_dir).collect(), key=lambda r: (r["query_id"], r["rank"])):
        got[r["query_id"]].append((r["vec_id"], r["score"]))
    assert sorted(got) == [i for i in ids if i % 20 == 0]
    hits = []
    for q, found in got.items():
        sims = x @ x[ids.index(q)]
        best = sorted(((-s, i) for s, i in zip(sims, ids, strict=True) if i != q))[:20]
        hits.append(len({i for _, i in best} & {i for i, _ in found}) / 20)
        assert len(found) == 20 and q not in dict(found)
        assert found == sorted(found, key=lambda f: (-f[1], f[0]))
        for i, s in found:
            assert s == pytest.approx(float(sims[ids.index(i)]), abs=1e-12)
    assert np.mean(hits) >= 0.9


def test_op5_odd_vectors(llm):
    rows = [(0, [1.0, 0.0]), (20, [0.0, 0.0]), (40, None), (60, [float("nan"), 1.0]), (80, [1.0, None]), (100, [2.0, 2.0])]
    rows += [(200 + i, [1.0, 0.0]) for i in range(50)] + [(300, [3.0, 0.0]), (301, [1.0, 2.0, 3.0])]
    df = llm.createDataFrame(rows, "vec_id long, embedding array<double>").withColumn("h1", F.lit(1))
    got = sorted(hnsw.nearest(llm, df, F.col("vec_id") % 20 == 0, 20).collect(), key=lambda r: (r["query_id"], r["rank"]))
    first = [(r["vec_id"], r["score"]) for r in got if r["query_id"] == 0]
    assert first == [(300, 3.0), (100, 2.0), *[(200 + i, 1.0) for i in range(18)]]
    assert {r["query_id"] for r in got} == {0, 100, 200, 220, 240, 300}
    assert hnsw.nearest(llm, df.limit(0), F.col("vec_id") % 20 == 0).count() == 0


def test_op8(llm, small, docs):
    rows = Q["op8_sharding"](llm, small).collect()
    assert sorted(r["doc_id"] for r in rows) == sorted(docs)
    sums, slots, place = collections.Counter(), collections.defaultdict(list), {}
    for r in rows:
        text = docs[r["doc_id"]]["text"]
        assert r["size"] == len((text or "").encode()) + 1 and r["text_crc32"] == zlib.crc32((text or "").encode()) and r["law"] == "bytes" and r["grown_shard"] is None
        sums[r["shard"]] += r["size"]
        slots[r["shard"]].append(r["slot"])
        assert place.setdefault(text, r["shard"]) == r["shard"]
    assert all(sorted(s) == list(range(len(s))) for s in slots.values()) and set(sums) <= set(range(8))
    largest = max(collections.Counter(docs[k]["text"] for k in docs).items(), key=lambda c: c[1] * (len((c[0] or "").encode()) + 1))
    assert max(sums.values()) - min(sums.values()) <= max(200, (len((largest[0] or "").encode()) + 1) * largest[1] - sum(sums.values()) // 8)


def test_op8_over_several_levels(llm):
    """Small buckets and a small driver share make three levels; a third of the rows repeat one row."""
    rng = np.random.default_rng(4)
    rows = [(i, "x" * int(n)) for i, n in enumerate(rng.integers(1, 200, 3000))] + [(7, "the same row")] * 1500 + [(None, None)] * 3
    docs = llm.createDataFrame(rows, "doc_id long, text string")
    got = sharding.shard_documents(llm, docs, 8, bundles=4, bucket_groups=16, driver_items=16, lot_rows=100).collect()
    assert collections.Counter(r["doc_id"] for r in got) == collections.Counter(r[0] for r in rows)
    slots, sums, place = collections.defaultdict(list), collections.Counter(), {}
    for r in got:
        slots[r["shard"]].append(r["slot"])
        sums[r["shard"]] += r["size"]
        assert place.setdefault(r["grp"], r["shard"]) == r["shard"]
    assert all(sorted(s) == list(range(len(s))) for s in slots.values())
    largest = max(sum(len(t or "") + 1 for _, t in rows if t == x) for x in {t for _, t in rows})
    assert max(sums.values()) - min(sums.values()) <= largest


def targets(sizes):
    order = sorted(sizes, key=lambda s: (s is None, s or ""))
    weight = {s: (5, 2, 1)[i % 3] for i, s in enumerate(order)}
    total, capped, free = float(sum(sizes.values())), {}, set(order)
    while True:
        left = total - sum(capped.values())
        share = {s: left * weight[s] / sum(weight[x] for x in free) for s in free}
        over = {s for s in free if share[s] > 3 * sizes[s]}
        if not over:
            return {**capped, **share}
        for s in over:
            capped[s] = 3.0 * sizes[s]
        free -= over
        if not free:
            return capped


def test_op9(llm, oracle_dir):
    docs = by_id(queries.table(llm, oracle_dir, "documents"))
    rows = Q["op9_mixing"](llm, oracle_dir).collect()
    again = {r["doc_id"]: (r["taken"], r["shards"]) for r in Q["op9_mixing"](llm, oracle_dir).collect()}
    assert sorted(r["doc_id"] for r in rows) == sorted(docs)
    sizes, taken, target = collections.Counter(), collections.Counter(), {}
    for r in rows:
        source = docs[r["doc_id"]]["source"]
        assert r["size"] == len(words(docs[r["doc_id"]]["text"])) and r["taken"] <= 3 * r["size"] and r["taken"] == r["copies"] * r["size"]
        assert again[r["doc_id"]] == (r["taken"], r["shards"])
        sizes[source] += r["size"]
        taken[source] += r["taken"]
        target[source] = r["target"]
    assert target == pytest.approx(targets(sizes))
    assert all(abs(taken[s] - target[s]) <= 0.03 * target[s] + 100 for s in target)
    spread = collections.Counter(s for r in rows for s in r["shards"])
    assert set(spread) == set(range(8))


def test_capped_targets(llm):
    for sizes in ({"a": 100, "b": 1000, "c": 10, None: 5}, {"a": 1}, {"a": 0, "b": 0}, {f"s{i}": (i * 37) % 101 for i in range(40)}):
        df = llm.createDataFrame([(s, n, 1) for s, n in sizes.items()], "source string, source_size long, n_rows long")
        got = {r["source"]: r["target"] for r in mixing.capped_targets(df).collect()}
        assert got == pytest.approx(targets(sizes) if sum(sizes.values()) else dict.fromkeys(sizes, 0.0))


def test_splitting_tree_keeps_every_count(llm):
    quotas = llm.createDataFrame([(0, 100), (1, 7), (2, 0), (3, 1)], "idx int, quota long")
    rows = mixing.splitting_tree(quotas, 6, 5).collect()
    per = collections.Counter()
    load = collections.Counter()
    for r in rows:
        per[r["idx"]] += r["n"]
        load[r["shard"]] += r["n"]
        assert r["n"] >= 0
    assert per == {0: 100, 1: 7, 2: 0, 3: 1} and max(load.values()) - min(load.values()) <= 3


def test_hypergeometric_draws(llm):
    df = llm.range(1, 2000).select(mixing.hypergeometric(F.lit(20), F.lit(8), F.lit(5), F.col("id") / 2000.0).alias("k"))
    seen = collections.Counter(r["k"] for r in df.collect())
    for k in range(6):
        want = math.comb(8, k) * math.comb(12, 5 - k) / math.comb(20, 5)
        assert seen[k] / 1999 == pytest.approx(want, abs=0.002)


def test_op10(llm, small, docs):
    got = by_id(Q["op10_lm_scoring"](llm, small))
    counts = collections.Counter()
    for k, r in docs.items():
        if fold_of(k, 10):
            counts.update([*words(r["text"]), None])
    n, v = sum(counts.values()), len(counts)
    for k, r in got.items():
        tokens = [*words(docs[k]["text"]), None]
        base = sum(math.log10((counts[t] + 0.1) / (n + 0.1 * (v + 1))) for t in tokens)
        assert (r["n_tokens"], r["n_known"], r["train_tokens"]) == (len(tokens), sum(counts[t] > 0 for t in tokens), n)
        assert r["base_score"] == pytest.approx(base, rel=1e-9) and r["score"] < 0 and r["held_out"] == (fold_of(k, 10) == 0)


def test_op10_rare_words_by_join(llm, small, docs, monkeypatch):
    want = {k: (r["n_known"], r["base_score"]) for k, r in by_id(Q["op10_lm_scoring"](llm, small)).items()}
    monkeypatch.setattr(maxent, "HOT_WORDS", 900)
    got = by_id(Q["op10_lm_scoring"](llm, small))
    assert {k: r["n_known"] for k, r in got.items()} == {k: v[0] for k, v in want.items()}
    assert all(r["base_score"] == pytest.approx(want[k][1], rel=1e-9) for k, r in got.items())


def test_op10_beats_unigrams(llm, oracle_dir):
    rows = [r for r in Q["op10_lm_scoring"](llm, oracle_dir).collect() if r["held_out"]]
    assert sum(r["score"] for r in rows) > sum(r["base_score"] for r in rows)


def operators(spark, docs):
    """Every operator over one table of documents, by name."""
    tox = toxicity.FtrlModel(np.array([3]), np.array([1.0], np.float32), -1.0)
    fair = quality.train_pairs(np.random.default_rng(0).random((50, quality.N_STATS)), np.arange(50) % 2)
    lang = langid.fit_languages(docs, fold(F.col("doc_id"), 5) != 7)
    return {
        "media": lambda: media.media_features(media.store_media(docs)),
        "join": lambda: ngram_join.ngram_components(spark, docs),
        "quality": lambda: quality.score_quality(docs, fair),
        "bpe": lambda: bpe.encode_digests(docs, queries.vocabulary()),
        "toxicity": lambda: toxicity.score_toxicity(docs, tox),
        "language": lambda: langid.predict_languages(docs, lang),
        "sharding": lambda: sharding.shard_documents(spark, docs),
        "mixing": lambda: mixing.mix_sources(spark, docs),
        "lm": lambda: maxent.score_documents(spark, docs, fold(F.col("doc_id"), 10) != 99),
    }


NAMES = ("media", "join", "quality", "bpe", "toxicity", "language", "sharding", "mixing", "lm")


@pytest.mark.parametrize("name", NAMES)
def test_odd_rows(llm, odd, name):
    extra = odd.withColumns({c: F.lit("clash") for c in ("shard", "score", "n", "size", "token", "h", "idx", "grp", "y")})
    rows = operators(llm, extra)[name]().collect()
    assert collections.Counter(r["doc_id"] for r in rows) == collections.Counter(r[0] for r in ODD)


@pytest.mark.parametrize("name", NAMES)
def test_no_rows(llm, nothing, name):
    assert operators(llm, nothing)[name]().count() == 0


def test_no_labels(llm, odd):
    labels = llm.createDataFrame([], "doc_id long, quality int, toxic int")
    everything = fold(F.col("doc_id"), 5) != 9
    assert {r["score"] for r in toxicity.score_toxicity(odd, toxicity.fit_toxicity(odd, labels, everything)).collect()} == {0.0}
    assert {r["score"] for r in quality.score_quality(odd, quality.fit_quality(odd, labels, everything)).collect()} == {1.0}
    blank = odd.withColumn("lang", F.lit(None).cast("string"))
    assert {r["lang_pred"] for r in langid.predict_languages(odd, langid.fit_languages(blank, everything)).collect()} == {"und"}


def test_texts_without_letters_are_undetermined(llm, odd):
    found = by_id(langid.predict_languages(odd, langid.fit_languages(odd, fold(F.col("doc_id"), 5) != 9)))
    assert {k for k, r in found.items() if r["lang_pred"] == "und"} == {1, 2, 3, 11}


def test_rows_of_one_id_with_different_texts_stay(llm):
    base = " ".join(f"w{i}" for i in range(40))
    rows = [(1, "alpha beta gamma delta epsilon", "a"), (1, "one two three four five six", "b"), (1, "one two three four five six", "b"), (5, base, "c"), (5, "quite another text that has no copy", "d"), (9, base + " end", "e"), (None, base, "f")]
    docs = llm.createDataFrame(rows, "doc_id long, text string, __kept string")
    kept = sorted((r["doc_id"] or 0, r["text"]) for r in ngram_join.one_of_each_group(llm, docs).collect())
    assert kept == sorted([(1, rows[0][1]), (1, rows[1][1]), (5, base), (5, rows[4][1]), (0, base)])
    found = collections.Counter((r["doc_id"], r["component_id"]) for r in ngram_join.ngram_components(llm, docs.select("doc_id", "text"), 5, 80, 100).collect())
    assert found == {(1, 1): 3, (5, 5): 2, (9, 5): 1, (None, None): 1}
    same = llm.createDataFrame([(3, "a b c d e f", "x")] * 4 + [(3, "A b c d e f", "y"), (4, "", "z"), (4, None, "z")], "doc_id long, text string, lang string")
    assert collections.Counter(r["doc_id"] for r in ngram_join.one_of_each_group(llm, same).collect()) == {3: 1, 4: 1}


def test_op2_by_joins_and_lots(llm, small, docs, monkeypatch):
    """Ids joined in place of bitmaps, and blocks cut into lots of three, change nothing."""
    want = sorted(map(tuple, ngram_join.ngram_components(llm, queries.table(llm, small, "documents")).collect()))
    monkeypatch.setattr(ngram_join, "BLOCK_LOT", 3)
    monkeypatch.setattr(ngram_join.only_of, "__defaults__", (1,))
    assert sorted(map(tuple, ngram_join.ngram_components(llm, queries.table(llm, small, "documents")).collect())) == want


def test_expanded_mix_keeps_shards_apart(llm, oracle_dir):
    docs = queries.table(llm, oracle_dir, "documents").withColumn("taken", F.lit(1))
    docs = docs.unionByName(docs.limit(3).withColumn("doc_id", F.lit(None).cast("long")))
    mixed = mixing.mix_sources(llm, docs, 8)
    rows = mixing.expand_mix(docs, mixed, 8, with_shard=True, task_words=5000).withColumn("p", F.spark_partition_id()).collect()
    units = collections.Counter((r["doc_id"], s["shard"]) for r in mixed.collect() if r["doc_id"] is not None for s in r["placements"])
    assert collections.Counter((r["doc_id"], r["mix_shard"]) for r in rows if r["doc_id"] is not None) == units
    assert sum(r["doc_id"] is None for r in rows) == 3
    shards_of = collections.defaultdict(set)
    for r in rows:
        shards_of[r["p"]].add(r["mix_shard"])
    assert all(len(s) == 1 for s in shards_of.values()) and len(shards_of) > 8
    order = [r["doc_id"] for r in rows if r["p"] == rows[0]["p"]]
    assert order != sorted(order, key=lambda i: i or 0)


def test_edge_blocks_are_filled_until_nothing_fits(llm):
    """Twenty long rows and many short ones in one block of a source: what is left is less than any row that is out."""
    rows = [(i, "w " * n, "s" if i % 2 else "t") for i, n in enumerate([300] * 20 + list(range(1, 12)))]
    docs = llm.createDataFrame(rows, "doc_id long, text string, source string")
    got = mixing.mix_sources(llm, docs, 2).collect()
    for source in ("s", "t"):
        mine = [r for r in got if r["source"] == source]
        left = mine[0]["target"] - sum(r["taken"] for r in mine)
        fewest = min(r["copies"] for r in mine)
        assert left >= 0 and all(r["size"] > left for r in mine if r["copies"] == fewest and r["copies"] < 3)


def test_samples_hold_one_text_per_id(llm):
    from snaplane.llm.training import labelled_sample

    docs = llm.createDataFrame([(1, f"t{i}") for i in range(200)] + [(2, None), (3, "x")], "doc_id long, text string")
    labels = llm.createDataFrame([(1, 0), (1, 1), (2, 1), (3, None), (None, 1)], "doc_id long, toxic int")
    assert sorted(map(tuple, labelled_sample(docs, labels, "toxic", F.lit(True), 10).collect())) == [(1, "t0", 1), (2, "", 1)]


def test_one_class_of_labels(llm, odd):
    everything = fold(F.col("doc_id"), 5) != 9
    for value in (0, 1):
        labels = llm.createDataFrame([(i, value, value) for i, *_ in ODD], "doc_id long, quality int, toxic int")
        toxic = [r["score"] for r in toxicity.score_toxicity(odd, toxicity.fit_toxicity(odd, labels, everything)).collect()]
        good = [r["score"] for r in quality.score_quality(odd, quality.fit_quality(odd, labels, everything)).collect()]
        assert len(toxic) == len(good) == len(ODD) and all(0 <= s <= 1 for s in toxic + good)


def test_odd_components(llm, odd):
    found = {r["doc_id"]: r["component_id"] for r in ngram_join.ngram_components(llm, odd).collect()}
    assert found[4] == found[5] == 4 and found[1] == 1 and found[2] == 2 and found[9] == 9
