"""The ten operators against brute force, and on nulls, empty and long texts, ties, repeated rows, empty tables and clashing columns."""

import hashlib
import itertools
import math
import random
import zlib

import numpy as np
import pytest
import tiktoken
import xxhash
from pyspark.sql import functions as F

from curvemesh.llm import bpe, components, decontaminate, kneser_ney, langid, line_dedup, lsh_forest, quality_lm, queries, simhash, token_rollup, toxicity, warc
from curvemesh.llm.common import Scratch

LONG = " ".join(f"word{i % 997} other" for i in range(12_000))
TEXTS = [None, "", "   \n\t ", "one", "two words", "a b c d", "A B C D", LONG, LONG + " end", "ünï cödé ЖЖ 日本語 \U0001f600 it's we'll", "x" * 9000, "line one here now\nline one here now\nother line of text", "1234 5678 !!! ???"]
WORDS = "the of and to in is it that for on with as was be by at from or an this".split()


@pytest.fixture(scope="module")
def docs(spark):
    """Edge texts; ids repeat once and are null once; columns clash with those that operators make."""
    rows = [(i, t, "en", f"s{i % 2}", i, "x") for i, t in enumerate(TEXTS)] + [(3, "one", "en", "s0", 0, "y"), (None, "four five six seven", None, None, 0, "z")]
    return spark.createDataFrame(rows, "doc_id bigint, text string, lang string, source string, n_tokens int, fp string")


def test_bpe_equals_one_pass(spark, docs):
    path, pattern = queries.vocabulary()
    plain = tiktoken.Encoding("plain", pat_str=pattern, mergeable_ranks=bpe.read_ranks(path), special_tokens={})
    rng = random.Random(3)
    alphabet = ["a", "b", "the", " ", "  ", "\n", "\t", "'", "ll", "'re", "1", "é", "日", " ", " ", "\x1c", "!", "\U0001f600"]
    texts = [t or "" for t in TEXTS] + ["".join(rng.choices(alphabet, k=rng.randint(0, 120))) for _ in range(400)]
    for leaf in (1, 3, 17, 4096):
        tree = bpe.TreeCodec(bpe.read_ranks(path), pattern, leaf_chars=leaf, window_chars=2)
        for t in texts if leaf < 100 else [LONG]:
            if leaf > 2 or len(t) < 2000:
                ids = tree.encode(t)
                assert ids == plain.encode_ordinary(t)
                assert tree.decode(ids) == t.encode()
    got = bpe.encode_documents(docs, path, pattern).collect()
    assert len(got) == len(TEXTS) + 2
    for r in got:
        want = plain.encode_ordinary(TEXTS[r.doc_id] or "") if r.doc_id is not None else plain.encode_ordinary("four five six seven")
        assert r.ids == want and r.n_tokens == len(want)
        assert r.ids_sha256 == hashlib.sha256(",".join(map(str, want)).encode()).hexdigest()
    back = bpe.decode_documents(bpe.encode_documents(docs, path, pattern), path, pattern).collect()
    assert {r.text for r in back} == {t or "" for t in TEXTS} | {"four five six seven"}
    assert bpe.encode_documents(docs.filter("false"), path, pattern).count() == 0


def test_language_profiles(spark, docs, sf):
    table = queries.table(spark, sf, "documents")
    got = queries.op2_language_id(spark, sf).join(table.select("doc_id", "lang"), "doc_id").collect()
    held = [r for r in got if r.held_out]
    assert len(got) == table.count() and all(r.held_out == (zlib.crc32(str(r.doc_id).encode()) % 4 == 2) for r in got)
    assert sum(r.lang_pred == r.lang for r in held) / len(held) > 0.95 and all(0 <= r.score <= 1 for r in got)
    assert langid.learn_profiles(docs.filter("false")) == {}
    profiles = langid.learn_profiles(docs)
    rows = {r.doc_id: r.lang_pred for r in langid.identify(docs, profiles).collect()}
    assert [rows[i] for i in (0, 1, 2, 12)] == ["und"] * 4 and rows[7] == "en"
    # ranks by plain counting
    codes = langid.letters("Ab ab, a!")
    grams, counts = langid.count_ngrams(codes)
    plain = {}
    for w in ("ab", "ab", "a"):
        p = "\x01" + w + "\x01"
        for g in [*w, *[p[i : i + 2] for i in range(len(p) - 1)], *[p[i : i + 3] for i in range(len(p) - 2)]]:
            plain[g] = plain.get(g, 0) + 1
    pack = lambda g: sum(ord(c) << 21 * (len(g) - 1 - i) for i, c in enumerate(g))
    assert dict(zip(grams.tolist(), counts.tolist())) == {pack(g): n for g, n in plain.items()}


def brute_lines(rows):
    """Removed (doc, line) by comparing every line with all earlier ones."""
    lines = sorted({(-math.inf if d is None else d, k, frozenset(w for w in x.lower().replace("\t", " ").split(" ") if w)) for d, t in rows if t is not None for k, x in enumerate(t.split("\n"))}, key=lambda v: v[:2])
    gone = set()
    for i, (d, k, s) in enumerate(lines):
        if s and any(o and 5 * len(o & s) >= 4 * len(o | s) and (e, j) < (d, k) for e, j, o in lines[:i]):
            gone.add((d, k))
    return gone


@pytest.mark.parametrize("large_group", [0.1, 1, 32])
def test_line_dedup_equals_brute_force(spark, docs, large_group):
    rng = random.Random(5)
    base = [[rng.choice(WORDS) + str(rng.randint(0, 40)) for _ in range(rng.randint(1, 14))] for _ in range(40)]
    rows = []
    for d in range(120):
        picked = []
        for _ in range(rng.randint(0, 4)):
            line = list(rng.choice(base))
            for _ in range(rng.choice([0, 0, 1, 2])):
                line[rng.randrange(len(line))] = "new" + str(rng.randint(0, 9))
            picked.append(" ".join(line))
        rows.append((d, "\n".join(picked)))
    for table in (spark.createDataFrame(rows, "doc_id bigint, text string"), docs):
        want = brute_lines([(r.doc_id, r.text) for r in table.collect()])
        found = line_dedup.removed_lines(table, large_group=large_group).collect()
        assert {(-math.inf if r.doc_id is None else r.doc_id, k) for r in found for k in r.removed} == want
    kept = {r.doc_id: r.text for r in line_dedup.deduplicate(docs).collect()}
    assert kept[11] == "line one here now\nother line of text" and kept[0] is None and kept[2] == TEXTS[2]
    assert line_dedup.deduplicate(docs).columns == docs.columns
    # beyond the broadcast bound the joins are shuffled, with the same result
    assert line_dedup.removed_lines(docs, broadcast_rows=0).count() == line_dedup.removed_lines(docs).count()
    assert line_dedup.removed_lines(docs.filter("false")).count() == 0


@pytest.mark.parametrize("similarity", [(4, 5)])
def test_line_dedup_meets_short_lists_from_the_larger_set(spark, similarity):
    """Every similar pair is among those found from the larger set alone, later line first, and none with itself, even if its document comes twice."""
    p, q = similarity
    rng = random.Random(3)
    base = [rng.sample(range(60), rng.randint(1, 20)) for _ in range(8)]
    rows = []
    for d in range(60):
        line = list(rng.choice(base))
        line[: rng.randint(0, 3)] = rng.sample(range(60), rng.randint(0, 4))
        rows.append((d, " ".join(f"w{i}" for i in line)))
    rows += [(7, rows[7][1] + " more"), (7, rows[7][1])]
    sets = line_dedup.split_lines(spark.createDataFrame(rows, "doc_id bigint, text string"), "doc_id", "text").select("d", "l", line_dedup.word_set(F.col("line")).alias("h"))
    posted = line_dedup.postings(line_dedup.prefixes(sets, line_dedup.rarity_table(sets), similarity))
    found = {(r.d, r.xd) for r in line_dedup.meet_smaller(posted.repartition(3, "tok"), similarity).collect()}
    words = [(d, set(text.split())) for d, text in rows]
    want = {(d, e) for d, s in words for e, o in words if e < d and s and o and q * len(s & o) >= p * len(s | o)}
    assert want <= found and all(e < d for d, e in found)


def test_line_dedup_behind_a_false_leader(spark):
    """A line passes the filters against its group's leader, isn't similar to it, and its similar earlier line has another min-hash."""
    rng = random.Random(9)
    signed = lambda w: (xxhash.xxh64_intdigest(w, seed=42) + (1 << 63)) % (1 << 64)
    pool = sorted((f"common{i}" for i in range(400)), key=signed)[100:]
    leader = sorted((f"family{i}" for i in range(100)), key=signed)
    assert signed(leader[0]) < signed(pool[0])

    def far():
        return [leader[0], *rng.sample(leader[1:], 86), *rng.sample(pool, 13)]

    rows = [(0, " ".join(pool * 200)), (1, " ".join(leader))]
    rows += [(2 + i, " ".join(far())) for i in range(40)]
    for i in range(20):
        line = far()
        other = [pool[rng.randrange(len(pool))] if w == leader[0] else w for w in line]
        rows += [(100 + 2 * i, " ".join(other)), (101 + 2 * i, " ".join(line))]
    want = brute_lines(rows)
    assert {(101 + 2 * i, 0) for i in range(20)} <= want
    found = line_dedup.removed_lines(spark.createDataFrame(rows, "doc_id bigint, text string")).collect()
    assert {(r.doc_id, k) for r in found for k in r.removed} == want


def test_toxicity(spark, docs):
    rng = random.Random(1)
    bad = ["vile", "scumword", "hateword"]
    rows, labels = [], []
    for i in range(900):
        toxic = i % 6 == 0
        w = [rng.choice(WORDS) + rng.choice(WORDS) for _ in range(rng.randint(20, 60))]
        if toxic:
            w[3:6] = bad
        rows.append((i, " ".join(w)))
        if i < 600:
            labels.append((i, int(toxic)))
    table = spark.createDataFrame(rows, "doc_id bigint, text string")
    marks = spark.createDataFrame(labels + [(1, None), (None, 1)], "doc_id bigint, toxic int")
    got = toxicity.scores(table, marks).collect()
    assert len(got) == 900 and all(0 <= r.score <= 1 for r in got)
    away = [r for r in got if r.doc_id >= 600]
    assert all(r.predicted == int(r.doc_id % 6 == 0) for r in away)
    assert toxicity.scores(docs, marks.filter("false")).count() == docs.count()
    assert {r.predicted for r in toxicity.scores(docs, marks).filter("n_words = 0").collect()} <= {0}
    assert toxicity.scores(docs.filter("false"), marks).count() == 0


def test_local_and_sharded_scores_agree(spark, sf):
    """The same sums whether a model's bigrams are all local or nearly all joined."""
    d = queries.table(spark, sf, "documents")
    scratch = Scratch(spark, "test")
    model = kneser_ney.train(d.select("text", F.lit(0).alias("cls")), 1, scratch)
    a = {r.doc_id: r.log_sum for r in kneser_ney.score(d, model, [1.0], scratch).collect()}
    b = {r.doc_id: r.log_sum for r in kneser_ney.score(d, model, [1.0], scratch, local_bigrams=10).collect()}
    assert a.keys() == b.keys() and all(abs(a[k] - b[k]) < 1e-6 * max(1, abs(a[k])) for k in a)


def test_kneser_ney_sums_to_one(spark):
    d = spark.createDataFrame([("a b a c a b", 0), ("b a c", 0), ("a a", 0)], "text string, cls int")
    m = kneser_ney.train(d, 1, Scratch(spark, "test"))
    t, v = m.tables[0], m.vocabulary
    counts = {r.key: r.n0 for r in m.counts.collect()}
    assert abs(t.lower.sum() - 1) < 1e-9
    for h in range(v.size):
        if t.total[h]:
            p = sum(kneser_ney.discounted(np.array([counts.get((h << 32) | w, 0)], dtype=float), t.d)[0] / t.total[h] + t.gamma[h] * t.lower[w] for w in range(v.size))
            assert abs(p - 1) < 1e-9


@pytest.mark.parametrize("gate", [None, 2.0])
def test_rare_words_are_modelled_like_frequent_ones(spark, gate):
    """The same sums for two classes whether a word has an id or a code."""
    rng = random.Random(3)
    rows = [(i, " ".join(rng.choice(WORDS[i % 3 :]) for _ in range(rng.randint(0, 25))), i % 2) for i in range(120)]
    rows += [(200 + i, "grim words " * 6 + "here", 1) for i in range(9)]
    d = spark.createDataFrame(rows, "doc_id bigint, text string, cls int")
    ask = d.select("doc_id", "text").union(spark.createDataFrame([(999, "never seen grim here"), (998, None)], "doc_id bigint, text string"))
    sums = []
    for vocab, local in ((1 << 18, 1 << 20), (6, 10), (0, 0)):
        model = kneser_ney.train(d.select("text", "cls"), 2, Scratch(spark, "test"), vocab, gate=gate)
        sums.append({r.doc_id: r.log_sum for r in kneser_ney.score(ask, model, [-1.0, 1.0], Scratch(spark, "test"), local_bigrams=local).collect()})
    assert len({round(x, 6) for x in sums[0].values()}) > 20
    for other in sums[1:]:
        assert other.keys() == sums[0].keys() and all(abs(other[k] - v) < 1e-4 * max(1, abs(v)) for k, v in sums[0].items())


def test_quality(spark, docs, sf):
    labels = queries.table(spark, sf, "labels")
    got = queries.op10_quality_perplexity(spark, sf).join(labels, "doc_id").collect()
    good, poor = ([r.kept for r in got if r.quality == q] for q in (1, 0))
    assert sum(good) / len(good) > 0.97 and sum(poor) / len(poor) < 0.6
    small = quality_lm.perplexities(docs, docs.select("doc_id"))
    assert small.count() == docs.count() and small.filter("n_words = 0 and kept").count() == 0
    assert quality_lm.perplexities(docs.filter("false"), docs.select("doc_id")).count() == 0
    assert quality_lm.perplexities(docs, docs.select("doc_id").filter("false")).filter("n_words > 0 and not kept").count() == 0


def test_forest_recall_and_edges(spark, sf):
    rows = queries.table(spark, sf, "embeddings")
    vectors = {r.vec_id: np.array(r.embedding, dtype=np.float64) for r in rows.collect()}
    got = {}
    for r in queries.op5_prefix_forest(spark, sf).collect():
        got.setdefault(r.query_id, []).append((r["rank"], r.vec_id, r.score))
    hits = total = 0
    for q in (v for v in vectors if v % 100 == 0):
        best = sorted((float(np.sqrt(((x - vectors[q]) ** 2).sum())), k) for k, x in vectors.items() if k != q)[:10]
        hits += len({k for _, k in best} & {v for _, v, _ in got[q]})
        total += len(best)
        assert [r for r, _, _ in sorted(got[q])] == list(range(1, 11))
        assert all(abs(s - np.sqrt(((vectors[v] - vectors[q]) ** 2).sum())) < 1e-12 for _, v, s in got[q])
    assert hits / total >= 0.9
    odd = spark.createDataFrame([(0, [1.0, 0.0]), (1, [1.0, 0.0]), (2, [1.0, 0.0]), (3, None), (4, [0.0, 0.0]), (5, [float("nan"), 1.0]), (6, [None, 1.0]), (7, []), (8, [3.0])], "vec_id bigint, embedding array<float>")
    found = lsh_forest.nearest(odd, odd.filter("vec_id = 0")).orderBy("rank").collect()
    assert [(r.vec_id, r.score) for r in found] == [(1, 0.0), (2, 0.0)]  # ties to the smaller id
    assert lsh_forest.nearest(odd.filter("false"), odd).count() == 0 and lsh_forest.nearest(odd, odd.filter("false")).count() == 0


def test_forest_shards_and_blocks(spark):
    rng = np.random.default_rng(0)
    x = rng.standard_normal((300, 8))
    rows = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(x)], "vec_id bigint, embedding array<double>")
    got = lsh_forest.nearest(rows, rows.filter("vec_id % 10 = 0"), k=3, shard_rows=64, query_rows=8, min_candidates=300).collect()
    for r in got:
        d = sorted((float(np.sqrt(((x[j] - x[r.query_id]) ** 2).sum())), j) for j in range(300) if j != r.query_id)
        assert (r.vec_id, r.score) == (d[r["rank"] - 1][1], pytest.approx(d[r["rank"] - 1][0]))


def test_warc(spark, duck, sf, tmp_path):
    ours = queries.op6_warc(spark, sf)
    from tests.conftest import same

    assert same(ours.select(*sorted(ours.columns)).collect()) == same(duck.execute(f"select payload_bytes, payload_digest, page_id, record_type, refers_to from ({queries.OP6_SQL})").df()[sorted(ours.columns)].astype(object).where(lambda f: f.notna(), None).values.tolist())
    big = "é" * 600
    odd = spark.createDataFrame([(1, "u", big), (2, None, big), (3, "u\r\nv", None), (4, "u", ""), (5, "u", "x"), (6, "u", "x"), (None, "u", big)], "page_id bigint, url string, html string")
    got = {r.page_id: r for r in warc.archive_pages(odd).collect()}
    assert got[1].record_type == "revisit" and got[1].refers_to == 2 and got[1].payload_bytes == 1200
    assert got[2].record_type == "response" and got[None].record_type == "response"
    assert got[3].payload_bytes == got[4].payload_bytes == 0 and got[5].record_type == got[6].record_type == "response"
    assert warc.archive_pages(odd.filter("false")).count() == 0
    # a monolith becomes one member a record, and each can be read alone
    from pyarrow import fs

    records = [warc.record_bytes("response", str(i), "u", hashlib.sha1(b"p%d" % i).hexdigest(), b"p%d" % i) for i in range(5)]
    (tmp_path / "mono.gz").write_bytes(warc.member(b"".join(records)))
    index = warc.normalise(fs.LocalFileSystem(), str(tmp_path / "mono.gz"), str(tmp_path / "out.gz"))
    for i, (rid, offset, length) in enumerate(index):
        head, body = warc.read_record(fs.LocalFileSystem(), str(tmp_path / "out.gz"), offset, length)
        assert rid == str(i) and body == b"p%d" % i and head["warc-type"] == "response"
    assert list(warc.split_records(warc.inflate(iter([(tmp_path / "out.gz").read_bytes()])))) == records


def test_warc_odd_rows_and_repeated_tries(spark, tmp_path):
    same_text, long = "z" * 1500, "é<b>" * 400_000
    rows = [(1, "u", same_text, "a", 7), (1, "u", same_text, "b", 8), (2, "v", same_text, "c", None), (2, "v", "w" * 1000, "d", 1), (3, "x", long, None, 2), (4, "y", long, "e", 3), (None, "n", same_text, "f", 4)]
    pages = spark.createDataFrame(rows, "page_id bigint, url string, html string, digest string, last_id bigint")
    got = sorted((r.page_id or 0, r.payload_bytes, r.record_type, r.refers_to or 0) for r in warc.archive_pages(pages).collect())
    assert got == [(0, 1500, "response", 0), (1, 1500, "revisit", 2), (1, 1500, "revisit", 2), (2, 1000, "response", 0), (2, 1500, "response", 0), (3, 2_000_000, "revisit", 4), (4, 2_000_000, "response", 0)]
    # the first try of every task is lost; the second gets its rows in another order
    folder, plan = f"file://{tmp_path}/tries", warc.plan_records(spark.createDataFrame([(i, "u", f"{i}" * 300) for i in range(40)], "page_id bigint, url string, html string")).coalesce(1)
    warc.write_archives(plan.sortWithinPartitions("page_id"), folder, 4000).collect()
    index = spark.createDataFrame(warc.write_archives(plan.sortWithinPartitions(F.desc("page_id")), folder, 4000).collect())
    assert index.select("archive").distinct().count() > 1
    assert sorted(r.page_id for r in warc.read_archives(spark, folder, index).collect()) == list(range(40))
    assert warc.read_archives(spark, folder, index).rdd.getNumPartitions() > 1


def test_rollup_is_idempotent(spark, docs, tmp_path):
    store = token_rollup.RollupStore(spark, f"file://{tmp_path}/store")
    assert store.totals().count() == 0
    assert store.apply("one", token_rollup.changes(docs, 1, "words-v1"))
    before = sorted(map(tuple, store.totals().collect()), key=str)
    assert not store.apply("one", token_rollup.changes(docs, 1, "words-v1"))
    assert sorted(map(tuple, store.totals().collect()), key=str) == before
    assert sum(r.n_tokens for r in store.totals().collect()) == sum(len((t or "").split(" ")) if (t or "").strip() else 0 for t in []) + sum(len((r.text or "").encode().split()) for r in docs.collect())
    store.apply("two", token_rollup.changes(docs, -1, "words-v1"))
    assert store.totals().count() == 0
    with pytest.raises(ValueError):
        store.apply("a/b", docs)
    assert token_rollup.maintain(docs.filter("false"), f"file://{tmp_path}/empty").count() == 0


def brute_components(fps):
    label = {f: f for f in fps}
    for a, b in itertools.combinations(sorted(fps), 2):
        if bin(a ^ b).count("1") <= 3:
            x, y = label[a], label[b]
            for k in label:
                if label[k] in (x, y):
                    label[k] = min(x, y)
    return label


def test_simhash(spark, docs, sf):
    def plain(text):
        w = (text or "").encode().lower().split()
        s = [b" ".join(w[i : i + 3]) for i in range(max(1, len(w) - 2))] if w else []
        h = [xxhash.xxh64_intdigest(x, 42) for x in s]
        return sum(1 << b for b in range(64) if sum(x >> b & 1 for x in h) * 2 > len(h)) if h else 0

    assert all(simhash.fingerprint(t) == plain(t) for t in TEXTS)
    rng = random.Random(2)
    centres = [rng.getrandbits(64) for _ in range(6)]
    fps = {c ^ sum(1 << b for b in rng.sample(range(64), rng.randint(0, 4))) for c in centres for _ in range(25)}
    signed = lambda f: f - (1 << 64) if f >> 63 else f
    found = simhash.links(spark.createDataFrame([(signed(f),) for f in fps], "fp bigint")).collect()
    want = {tuple(sorted((signed(a), signed(b)))) for a, b in itertools.combinations(fps, 2) if bin(a ^ b).count("1") <= 3}
    assert sorted(tuple(r) for r in found) == sorted(want)
    table = queries.table(spark, sf, "documents")
    got = queries.op8_simhash(spark, sf).collect()
    by = {r.doc_id: int(r.fingerprint, 16) for r in got}
    assert all(by[r.doc_id] == simhash.fingerprint(r.text) for r in table.limit(200).collect())
    label = brute_components(set(by.values()))
    smallest = {}
    for d, f in by.items():
        smallest[label[f]] = min(d, smallest.get(label[f], d))
    assert all(r.component_id == smallest[label[by[r.doc_id]]] for r in got)
    edge = {r.doc_id: r for r in simhash.near_duplicates(docs).collect()}
    assert edge[0].fp == edge[1].fp == edge[2].fp == 0 and edge[2].component_id == 0 and edge[6].component_id == 5
    assert simhash.near_duplicates(docs.filter("false")).count() == 0


def test_simhash_variants_are_never_broadcast(spark, tmp_path):
    """64 rows a fingerprint: the planner's size of them is that of the table before, so small tables show what large ones do."""
    spark.range(1000).selectExpr("xxhash64(id) as fp").write.parquet(f"{tmp_path}/fps")
    plan = simhash.links(spark.read.parquet(f"{tmp_path}/fps"))._jdf.queryExecution().executedPlan().toString()
    assert "SortMergeJoin" in plan and "Broadcast" not in plan


def test_components_of_a_chain(spark):
    n = 200
    links = spark.createDataFrame([(i, i + 1) for i in range(n)] + [(5, 5), (1000, 2000), (2000, 1000)], "a bigint, b bigint")
    got = {r.node: r.root for r in components.connected_components(links, Scratch(spark, "test")).collect()}
    assert all(got[i] == 0 for i in range(n + 1)) and got[2000] == got[1000] == 1000


def test_decontamination(spark, docs):
    rng = random.Random(4)

    def distance(p, t):
        row = [0] * (len(t) + 1)
        for i, c in enumerate(p, 1):
            new = [i]
            for j, d in enumerate(t, 1):
                new.append(min(row[j] + 1, new[-1] + 1, row[j - 1] + (c != d)))
            row = new
        return min(row)

    for _ in range(200):
        p, t = ("".join(rng.choices("abc", k=rng.randint(1, n))) for n in (70, 90))
        got = decontaminate.best_occurrence(p, t, len(p))
        assert got[0] == distance(p, t)
    items = [" ".join(rng.choice(WORDS) + rng.choice(WORDS) for _ in range(30)) for _ in range(5)]
    rows = []
    for i in range(60):
        noise = [rng.choice(WORDS) + rng.choice(WORDS) for _ in range(80)]
        text = list(items[i % 5])
        for _ in range(i % 12):
            text[rng.randrange(len(text))] = rng.choice("abcxyz ")
        rows.append((i, " ".join(noise[:40]) + "  \n" + ("".join(text).upper() if i < 40 else "") + " " + " ".join(noise[40:])))
    table = spark.createDataFrame(rows, "doc_id bigint, text string")
    bench = spark.createDataFrame([(k, t) for k, t in enumerate(items)] + [(9, None), (10, "short"), (None, "x" * 50)], "item_id bigint, text string")
    got = {(r.doc_id, r.item_id): r.distance for r in decontaminate.matches(table, bench).collect()}
    want = {}
    for d, t in rows:
        for k, p in enumerate(items):
            n = distance(decontaminate.normalise(p), decontaminate.normalise(t))
            if n <= int(len(decontaminate.normalise(p)) * decontaminate.ERROR_SHARE):
                want[(d, k)] = n
    assert got == want and len(want) > 20
    assert {(r.doc_id, r.item_id) for r in decontaminate.matches(table, bench, block_chars=100).collect()} == set(want)
    assert decontaminate.matches(docs, bench.filter("false")).count() == 0 and decontaminate.matches(docs.filter("false"), bench).count() == 0


def test_decontamination_of_short_and_odd_items(spark, docs):
    bench = spark.createDataFrame([(1, "two words"), (2, " B  c "), (3, "wo"), (None, "one"), (4, "  "), (5, None), (6, "four five six seven"), (7, "FOUR five six seven")], "item_id bigint, text string")
    got = sorted(((r.doc_id, r.item_id, r.distance) for r in decontaminate.matches(docs, bench).collect()), key=str)
    want = [(4, 1, 0), (5, 2, 0), (6, 2, 0), (3, None, 0), (3, None, 0), (11, None, 0), (None, 6, 0), (None, 7, 0)]
    assert got == sorted(want, key=str)  # null ids, repeated rows and repeated items each count; "wo" is only a part of a word


def brute_kneser_ney(trusted, texts):
    """Perplexities by plain dictionaries: interpolated bigrams over continuation counts over a uniform floor."""
    split = lambda t: (t or "").split()
    pairs = {}
    for t in trusted:
        for h, w in itertools.pairwise(["<s>", *split(t)]):
            pairs[h, w] = pairs.get((h, w), 0) + 1
    vocabulary = {w for _, w in pairs}

    def d(counts):
        return kneser_ney.discounts(*[float(sum(c == i for c in counts)) for i in (1, 2, 3, 4)])

    def cut(n, k):
        return max(n - k[min(n, 3)], 0.0)

    before, after, kinds = {}, {}, {}
    for (h, w), n in pairs.items():
        before[w] = before.get(w, 0) + 1
        after[h] = after.get(h, 0) + n
        kinds.setdefault(h, []).append(n)
    low, high = d(before.values()), d(pairs.values())
    kept = {w: cut(n, low) / len(pairs) for w, n in before.items()}
    floor = (1 - sum(kept.values())) / (len(vocabulary) + 2)

    def p(h, w):
        below = kept.get(w, 0.0) + floor
        if h not in after:
            return below
        return cut(pairs.get((h, w), 0), high) / after[h] + sum(high[min(n, 3)] for n in kinds[h]) / after[h] * below

    out = []
    for t in texts:
        words = split(t)
        out.append(math.exp(-sum(math.log(p(h if h in vocabulary or h == "<s>" else None, w)) for h, w in itertools.pairwise(["<s>", *words])) / len(words)) if words else None)
    return out


@pytest.mark.parametrize("local,vocab", [(1 << 20, 1 << 18), (40, 1 << 18), (0, 1 << 18), (1 << 20, 5), (3, 9), (0, 0)])
def test_perplexities_equal_brute_force(spark, local, vocab):
    rng = random.Random(8)
    texts = [" ".join(rng.choice(WORDS[: rng.choice([4, 18])]) for _ in range(rng.randint(0, 30))) for _ in range(300)] + [None, "", "quite unseen words here"]
    rows = [(i, t, "en" if i % 3 else "fr") for i, t in enumerate(texts)]
    table = spark.createDataFrame(rows, "doc_id bigint, text string, lang string")
    trusted = [i for i in range(303) if i % 2]
    got = {r.doc_id: r for r in quality_lm.perplexities(table, spark.createDataFrame([(i,) for i in trusted], "doc_id bigint"), local_bigrams=local, vocab_size=vocab).collect()}
    fold = lambda i: zlib.crc32(f"fold{i}".encode()) % quality_lm.FOLDS
    want = brute_kneser_ney([texts[i] for i in trusted if fold(i)], texts)
    assert len(got) == 303 and all((got[i].perplexity is None) == (v is None) and (v is None or abs(got[i].perplexity - v) < 1e-6 * v) for i, v in enumerate(want))
    for lang in ("en", "fr"):
        held = sorted(want[i] for i in trusted if fold(i) == 0 and rows[i][2] == lang and want[i] is not None)
        cut = held[math.ceil(quality_lm.QUANTILE * len(held)) - 1]
        assert all(abs(r.threshold - cut) < 1e-6 * cut and r.kept == (r.perplexity is not None and r.perplexity <= r.threshold) for r in got.values() if r.lang == lang)


def test_perplexities_in_rounds_leave_no_model_tables(spark, tmp_path, monkeypatch):
    """Texts are scored in rounds against one packed table; the model's own tables go once it is packed, and results are those of one round."""
    from pathlib import Path

    from curvemesh.llm import common

    rng = random.Random(9)
    rows = [(None if i % 50 == 7 else i % 240, " ".join(rng.choice(WORDS) for _ in range(rng.randint(0, 30))) if i % 40 else None, "en") for i in range(300)]
    table = spark.createDataFrame(rows, "doc_id bigint, text string, lang string")
    monkeypatch.setattr(common, "scratch_root", lambda _: f"file://{tmp_path}")
    ask = lambda: sorted((r.doc_id is None, r.doc_id or 0, r.n_words, f"{r.perplexity:.9g}" if r.perplexity else "", r.kept) for r in quality_lm.perplexities(table, table.select("doc_id"), local_bigrams=3, vocab_size=9).collect())
    found = ask()
    left = {p.name.split("-", 1)[1] for p in Path(tmp_path).glob("*/*")}
    assert len(found) == 300 and "scored" in left and not {n for n in left if n in ("frequent", "rare-corrections", "packed")}
    monkeypatch.setattr(quality_lm, "ROUNDS", 1)
    assert ask() == found


def test_hashes_are_packed_in_fewer_than_eight_bytes():
    rng = np.random.default_rng(5)
    keys = np.unique(rng.integers(-(1 << 63), 0, 20_000))
    values = np.arange(len(keys), dtype=np.float32)
    packed = list(kneser_ney.pack(keys, values, 16))
    assert sum(len(k) for _, k, _ in packed) < 7.1 * len(keys)
    back = {int(k): v for _, ks, vs in packed for k, v in zip(kneser_ney.unpack(ks), np.frombuffer(vs, dtype=np.float32), strict=True)}
    assert back == dict(zip(keys.tolist(), values, strict=True)) and len({at for at, _, _ in packed}) == 16
    for few in ([5], [-7], [0, 1 << 62], [-(1 << 63), -1]):
        assert [x for _, ks, _ in kneser_ney.pack(np.array(few), np.zeros(len(few), dtype=np.float32), 1) for x in kneser_ney.unpack(ks)] == few
