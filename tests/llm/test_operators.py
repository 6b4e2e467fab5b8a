"""The training-data operators against brute force, and on nulls, empty and long texts, ties, repeats, empty tables and clashing names."""

import hashlib
import html as H
import random
import re

import numpy as np
import pytest
from pyspark.sql import functions as F

LONG = "wort eins zwei " * 3000
SCHEMA = "doc_id bigint, text string, lang string, source string, n_chars bigint, id bigint, size int, spans string, n string, score string, h int, b int, tiles string, x string, taken string, members string, turn string, shard int"


def odd_docs(spark, rows=None):
    """Documents with every awkward case, and extra columns whose names the operators use themselves."""
    if rows is None:
        rows = [(1, "alpha beta gamma delta epsilon zeta eta theta iota kappa"), (2, "Alpha beta gamma delta epsilon zeta eta theta iota kappa"), (3, None), (4, ""), (5, "   \n\t"), (6, LONG), (6, LONG), (None, "no id here at all, really none"), (7, "one"), (8, "two words"), (9, "ünïcödé 中文 \U0001f600 text with token = abcdef123456")]
    extra = (7, 7, "s", "n", "x", 1, 2, "t", "q", "k", "m", "u", 3)
    return spark.createDataFrame([(i, t, "en" if t else None, None if i == 3 else f"s{(i or 0) % 3}", len(t) if t else None, *extra) for i, t in rows], SCHEMA)


def empty_docs(spark):
    return odd_docs(spark, [])


# --- 7: byte-level BPE ----------------------------------------------------------------------------------------------


@pytest.fixture(scope="module")
def tiktoken_coder():
    import base64

    from leanrules import _tokenizer_assets as P
    import tiktoken

    ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, open(P.path("byte_bpe_50k.tiktoken"), "rb"))}
    return tiktoken.Encoding("own", pat_str=P.PATTERN, mergeable_ranks=ranks, special_tokens={})


def coder():
    from leanrules import _tokenizer_assets as P

    from leanrules.llm.bpe import coder, read_ranks

    return coder(read_ranks(P.path("byte_bpe_50k.tiktoken")), P.PATTERN, True)


def test_bpe_equals_the_reference_coder(tiktoken_coder):
    c, rnd = coder(), random.Random(1)
    texts = ["", " ", "a", "hello world", "hello", LONG[:500], "a" * 5000, "\n\n x  y \n", "it's we'll I'D", "<|endoftext|>"]
    alphabet = "aa bc'sdt  \n\t\x1c\x85  éß中١²½ᾳ!#.\x0b\U0001f600"
    texts += ["".join(rnd.choice(alphabet) for _ in range(rnd.randint(0, 30))) for _ in range(3000)]
    texts += ["".join(chr(k) for k in range(a, a + 40)) for a in range(0, 0xD000, 997)]
    for t in texts:
        packed = c.packed(t)
        assert np.frombuffer(packed, "<u4").tolist() == tiktoken_coder.encode_ordinary(t)
        assert c.decoded(packed) == t.encode()


def test_a_chunk_is_not_taken_for_a_whole_text(tiktoken_coder):
    c = coder()
    for t in ("so hello", "hello"):
        assert np.frombuffer(c.packed(t), "<u4").tolist() == tiktoken_coder.encode_ordinary(t)


def test_bpe_of_hostile_long_texts(tiktoken_coder):
    import time

    c, rnd = coder(), random.Random(3)
    texts = ["ab" * 50_000, "".join(rnd.choice("abc") for _ in range(100_000)), "".join(rnd.choice("aé中\U0001f600") for _ in range(50_000)), " " * 100_000 + "x", "x " * 100_000, "0" * 100_000, "\n" * 50_000 + " " * 50_000]
    began = time.time()
    for t in texts:
        assert np.frombuffer(c.packed(t), "<u4").tolist() == tiktoken_coder.encode_ordinary(t)
    assert time.time() - began < 60


def test_bpe_of_small_vocabularies_and_other_patterns():
    from leanrules.llm.bpe import BytePairCoder

    rnd = random.Random(4)
    for _ in range(30):
        parts, ranks = ["a", "b", "c"], {bytes([k]): k for k in range(256)}
        for i in range(rnd.randint(1, 25)):
            parts.append(rnd.choice(parts) + rnd.choice(parts))
            ranks.setdefault(parts[-1].encode(), 256 + i)
        c = BytePairCoder(ranks, r"(?s).+")
        for _ in range(60):
            t = "".join(rnd.choice("abc ") for _ in range(rnd.randint(1, 14)))
            whole = ranks.get(t.encode())
            want = [whole] if whole is not None else [ranks[p.encode()] for p in c.merged(t)]
            assert np.frombuffer(c.packed(t), "<u4").tolist() == want


def test_bpe_documents(spark, tiktoken_coder):
    from leanrules import _tokenizer_assets as P

    from leanrules.llm.bpe import encode_documents

    docs = odd_docs(spark)
    got = encode_documents(docs, P.path("byte_bpe_50k.tiktoken"), P.PATTERN, with_ids=True).collect()
    want = sorted((r.doc_id or -1, tuple(tiktoken_coder.encode_ordinary(r.text or ""))) for r in docs.collect())
    assert sorted((r.doc_id or -1, tuple(r.ids)) for r in got) == want
    assert all(r.ids_sha256 == hashlib.sha256(np.array(r.ids, "<u4").tobytes()).hexdigest() for r in got)
    assert encode_documents(empty_docs(spark), P.path("byte_bpe_50k.tiktoken"), P.PATTERN).count() == 0


# --- 6: secrets -----------------------------------------------------------------------------------------------------

RX = [("assign", re.compile(r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.I | re.A), 2, 6), ("access", re.compile("AKIA[A-Z0-9]+"), 0, 20), ("hex", re.compile("[0-9a-f]+"), 0, 24)]


def base_spans(text):
    out = []
    for k, (name, rx, group, least) in enumerate(RX):
        out += [(m.start(), k, f"{name}:{m.start()}:{m.end()}") for m in rx.finditer(text or "") if len(m[group]) >= least]
    return ",".join(x[2] for x in sorted(out))


def test_secret_spans(spark):
    from leanrules.llm.secrets import joined, redacted, scan_secrets

    rnd = random.Random(2)
    bits = ["token:", "token = ", "Secret=", "api_key:'", "apikey\":\"", "AKIA", "ABCDEFGH12345678", "0123456789abcdef", "é中\U0001f600", " ", "\n", "abc", "pass", "password  =  ", "deadbeef", "=", "-"]
    texts = ["".join(rnd.choice(bits) for _ in range(rnd.randint(0, 14))) for _ in range(1500)] + [None, "", "token:token:abcdefgh", "x" * 30, LONG]
    texts += ["key Zx8Qp2Lm9Vt4Rk7Wn3Yb6 end", "an id 123e4567-e89b-12d3-a456-426614174000 here", "path/2024-01-05/some_report_name", "averyveryverylongwordindeed", "9F3A0C7E1B5D8264A0C1 upper hex"]
    docs = spark.createDataFrame([(i, t, "q", 1) for i, t in enumerate(texts)], "doc_id long, text string, kind string, found int")
    got = {r.doc_id: r for r in scan_secrets(docs).select("doc_id", "kind", joined(F.col("base_spans")).alias("b"), joined(F.col("spans")).alias("s"), redacted(F.col("text"), F.col("spans")).alias("r")).collect()}
    for i, t in enumerate(texts):
        assert got[i].b == base_spans(t), t
        assert set(filter(None, got[i].b.split(","))) <= set(got[i].s.split(","))
    tail = got[len(texts) - 5], got[len(texts) - 4], got[len(texts) - 3], got[len(texts) - 2], got[len(texts) - 1]
    assert tail[0].s.startswith("entropy_base64:4:") and tail[0].r == "key [SECRET] end"
    assert [x.s for x in tail[1:4]] == ["", "", ""]
    assert tail[4].s.startswith("entropy_hex:0:20")


def test_peak_entropy_is_the_best_window(spark):
    from collections import Counter
    from math import log2

    from leanrules.llm.secrets import ALPHABETS, peak_entropy

    rnd = random.Random(5)
    texts = ["".join(rnd.choice("aabbc0189Z") for _ in range(rnd.randint(20, 60))) for _ in range(60)]
    got = spark.createDataFrame([(t,) for t in texts], "s string").select("s", peak_entropy(F.col("s"), ALPHABETS["base64"]).alias("e")).collect()
    for r in got:
        want = max(-sum(c / 20 * log2(c / 20) for c in Counter(r.s[i : i + 20]).values()) for i in range(len(r.s) - 19))
        assert abs(want - r.e) < 1e-9


def test_secrets_of_hostile_long_texts(spark):
    import time

    from leanrules.llm.secrets import joined, redacted, scan_secrets

    rnd = random.Random(6)
    base64 = "".join(rnd.choice("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789+/") for _ in range(1_000_000))
    texts = ["a_1_" * 250_000, base64, "token=Zx8Qp2Lm9Vt4Rk7Wn3Yb6 " * 100_000, "key Zx8Qp2Lm9Vt4Rk7Wn3Yb6 " * 40_000, "0123456789abcdef" * 60_000, "secret" + " " * 1_000_000, "AKIA" * 250_000, "é" * 1_000_000]
    began = time.time()
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").repartition(8)
    got = {r.doc_id: r for r in scan_secrets(docs).select("doc_id", joined(F.col("base_spans")).alias("b"), joined(F.col("spans")).alias("s"), redacted(F.col("text"), F.col("spans")).alias("r")).collect()}
    assert time.time() - began < 120
    for i, t in enumerate(texts):
        assert got[i].b == base_spans(t)
    assert got[0].s == "" and got[1].s == "entropy_base64:0:1000000" and got[2].s == got[2].b
    assert got[2].r == "[SECRET] " * 100_000 and got[3].r == "key [SECRET] " * 40_000 and got[4].r == "[SECRET]" and got[5].r == texts[5]


def test_redaction_merges_overlaps(spark):
    from leanrules.llm.secrets import redacted

    rnd = random.Random(7)
    rows = []
    for i in range(300):
        t = "".join(rnd.choice("ab é中\U0001f600\n") for _ in range(rnd.randint(0, 60)))
        spans = sorted((a, rnd.randint(a + 1, len(t))) for a in (rnd.randrange(len(t)) for _ in range(rnd.randint(0, 5) if t else 0)))
        want, at = "", 0
        for a, b in spans:
            if a >= at:
                want += t[at:a] + "[SECRET]"
            at = max(at, b)
        rows.append((i, t, spans, want + t[at:]))
    got = spark.createDataFrame(rows, "i int, t string, spans array<struct<start:bigint,end:bigint>>, want string").select("want", redacted(F.col("t"), F.col("spans"), page=4).alias("got")).collect()
    assert all(r.want == r.got for r in got)


def test_secrets_edges(spark):
    from leanrules.llm.secrets import scan_secrets

    assert scan_secrets(odd_docs(spark), spans_col="all_spans").count() == 11
    assert scan_secrets(empty_docs(spark)).count() == 0


# --- 3: Jaccard join ------------------------------------------------------------------------------------------------


def brute_components(rows, n, num, den=100):
    sets = []
    for _, t in rows:
        w = (t or "").encode().lower().split()
        sets.append(frozenset(zip(*[w[k:] for k in range(n)], strict=False)) if len(w) >= n else frozenset([tuple(w)] if w else []))
    root = list(range(len(rows)))

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for a in range(len(rows)):
        for b in range(a):
            both = len(sets[a] & sets[b])
            if both and both * den >= num * (len(sets[a]) + len(sets[b]) - both):
                root[find(a)] = find(b)
    least = {}
    for k, (i, _) in enumerate(rows):
        if i is not None:
            r = find(k)
            least[r] = min(i, least.get(r, i))
    return sorted((i if i is not None else -1, len(s), -1 if (c := least.get(find(k)) if s else i) is None else c) for k, ((i, _), s) in enumerate(zip(rows, sets, strict=True)))


@pytest.mark.parametrize(("n", "num", "tile"), [(3, 90, 4_000_000), (5, 80, 4_000_000), (1, 80, 300), (2, 90, 50)])
def test_jaccard_components(spark, n, num, tile):
    from leanrules.llm.jaccard import jaccard_components

    rnd = random.Random(num + n)
    vocabulary = [f"w{k}" for k in range(300)]
    rows = []
    for _ in range(50):
        base = [rnd.choice(vocabulary) for _ in range(rnd.choice([3, 5, 9, 12, 20, 40, 90, 300]))]
        for _ in range(6):
            own = list(base)
            for _ in range(rnd.randint(0, max(1, len(own) // 25))):
                own[rnd.randrange(len(own))] = rnd.choice(vocabulary)
            rows.append((len(rows), " ".join(own)))
    rows += [(900, None), (901, ""), (902, "a"), (903, "A"), (904, "b a"), (905, rows[0][1]), (905, rows[0][1]), (None, rows[6][1]), (None, "solitary text of no other kin")]
    got = jaccard_components(odd_docs(spark, rows), n=n, num=num, tile=tile).collect()
    assert sorted((-1 if r.doc_id is None else r.doc_id, r.n_shingles, -1 if r.component_id is None else r.component_id) for r in got) == brute_components(rows, n, num)


def test_jaccard_edges(spark):
    from leanrules.llm.jaccard import jaccard_components

    assert jaccard_components(empty_docs(spark)).count() == 0
    assert jaccard_components(odd_docs(spark)).count() == 11


# --- 9: sharding, 2: mixing -----------------------------------------------------------------------------------------


def many_docs(spark, n=6000):
    text = F.when(F.col("id") % 3 == 0, F.lit("hot text of many copies")).otherwise(F.repeat(F.concat(F.lit("w"), F.col("id").cast("string"), F.lit(" ")), (F.col("id") % 37 + 1).cast("int")))
    return spark.range(n).select(F.col("id").alias("doc_id"), text.alias("text"), F.when(F.col("id") % 3 == 0, "big").when(F.col("id") % 50 == 1, None).otherwise(F.concat(F.lit("s"), (F.col("id") % 7).cast("string"))).alias("source"))


def test_shards(spark):
    from leanrules.llm.sharding import shard_by_size

    got = shard_by_size(many_docs(spark)).toPandas()
    assert len(got) == 6000 and got.doc_id.nunique() == 6000 and set(got.law) == {"bytes"} and got.grown_shard.isna().all()
    sizes = got.groupby("shard")["size"].sum()
    assert len(sizes) == 24 and sizes.max() <= 1.1 * sizes.mean() and sizes.min() >= 0.9 * sizes.mean()
    for _, slots in got.groupby("shard").slot:
        assert sorted(slots) == list(range(len(slots)))
    assert got.sort_values("doc_id").shard.tolist() == shard_by_size(many_docs(spark).repartition(5)).toPandas().sort_values("doc_id").shard.tolist()


def test_shard_edges(spark):
    import zlib

    from leanrules.llm.sharding import shard_by_size

    assert shard_by_size(empty_docs(spark)).count() == 0
    got = shard_by_size(odd_docs(spark)).collect()
    assert len(got) == 11 and {r.doc_id: (r.size, r.text_crc32) for r in got}[3] == (8, 0)
    assert {r.doc_id: r.text_crc32 for r in got}[7] == zlib.crc32(b"one")


def test_targets_stop_at_twice_the_source():
    from leanrules.llm.mixing import capped_targets

    got = capped_targets([100, 10, 10], [5, 2, 1], 180, 2)
    assert got[1:] == [20, 20] and abs(got[0] - 140) < 1e-9
    assert capped_targets([0, 0], [5, 2], 0, 2) == [0, 0]


def test_flow_repeats_only_where_it_must():
    from leanrules.llm.mixing import least_cost_flow

    # pattern 0: only source 0; pattern 1: both sources
    got = least_cost_flow([100, 100], [[0], [0, 1]], [100, 150], [0, 1])
    assert got == {(0, 0): 100, (1, 1): 150}
    got = least_cost_flow([10, 50], [[0], [0, 1]], [40, 30], [0, 1])
    assert sum(v for (p, s), v in got.items() if s == 0) == 40 and sum(v for (p, s), v in got.items() if s == 1) == 30
    assert sum(v for (p, s), v in got.items() if p == 0) <= 20


def test_mix(spark):
    from leanrules.llm.mixing import mix_single_sources

    docs = many_docs(spark)
    got = mix_single_sources(docs, keep=["source"]).toPandas()
    assert len(got) == 6000 and (got.taken <= 2 * got["size"]).all()
    by = got.groupby(got.source.fillna("~")).agg(size=("size", "sum"), source_size=("source_size", "first"), target=("target", "first"), taken=("taken", "sum"))
    assert (by["size"] == by.source_size).all()
    assert abs(by.target.sum() - 1.5 * by["size"].sum()) < 1e-6
    assert (abs(by.taken - by.target) <= 40).all()
    again = mix_single_sources(docs.repartition(7)).toPandas().sort_values("doc_id")
    assert again.taken.tolist() == got.sort_values("doc_id").taken.tolist()


def test_mix_overlapping_sources_and_edges(spark):
    from leanrules.llm.mixing import mix_single_sources, mix_sources

    docs = many_docs(spark, 600).withColumn("of", F.when(F.col("doc_id") % 2 == 0, F.array(F.lit("a"), F.lit("b"))).otherwise(F.array(F.lit("a"))))
    got = mix_sources(docs, F.col("of")).toPandas()
    assert (got.taken <= 2 * got["size"]).all() and got.taken.sum() > 0
    assert all(set(s) <= set(m) for s, m in zip(got.sources_of, got.members, strict=True))
    assert mix_single_sources(empty_docs(spark)).count() == 0
    odd = mix_single_sources(odd_docs(spark)).collect()
    assert len(odd) == 11 and all(r.taken == 0 for r in odd if r.doc_id in (3, 4, 5))


# --- 4: quality -----------------------------------------------------------------------------------------------------


def test_quality_held_out(spark):
    from leanrules.llm.quality import quality_scores

    rnd = random.Random(3)
    words = ["the", "house", "river", "stone", "walks", "slowly", "green", "into", "and", "over"]
    rows, labels = [], []
    for i in range(1500):
        good = rnd.random() < 0.8
        w = [rnd.choice(words) for _ in range(rnd.randint(5, 80))]
        rows.append((i, " ".join(w).capitalize() + "." if good else " ".join(x.upper() + "!!" for x in w)))
        if i % 2:
            labels.append((i, int(good), 0))
    rows += [(5000, None), (5001, ""), (None, "no id"), (5002, LONG), (5002, LONG)]
    labels += [(None, 1, 0), (1, None, 0)]
    docs, named = odd_docs(spark, rows), spark.createDataFrame(labels, "doc_id long, quality int, toxic int")
    got = quality_scores(docs, named).toPandas()
    assert len(got) == len(rows) and got.score.between(0, 1).all() and ((got.score >= 0.7).astype(int) == got.predicted).all()
    truth = {i: int("!!" not in (t or "!!")) for i, t in rows if i is not None and i < 5000}
    held = got[got.held_out & got.doc_id.isin(list(truth))]
    assert len(held) > 200 and (held.predicted == held.doc_id.map(truth)).mean() > 0.97
    flipped = named.withColumn("quality", F.when(F.pmod(F.crc32(F.col("doc_id").cast("string").cast("binary")), F.lit(4)) == 2, 1 - F.col("quality")).otherwise(F.col("quality")))
    assert quality_scores(docs, flipped).toPandas().sort_values("doc_id").score.tolist() == got.sort_values("doc_id").score.tolist()


def test_quality_edges(spark):
    from leanrules.llm.quality import quality_scores

    labels = spark.createDataFrame([], "doc_id long, quality int, toxic int")
    assert {r.score for r in quality_scores(odd_docs(spark), labels).collect()} == {0.5}
    assert quality_scores(empty_docs(spark), labels).count() == 0


# --- 5: fingerprints ------------------------------------------------------------------------------------------------


def test_window_entropies():
    from math import log2

    from leanrules.llm import fingerprints as P

    texts = [b"hello world this is a test of a window that slides along and along, 12345 " * 3, b"short", b"", b"a" * 100, bytes(range(97, 123)) * 4, LONG.encode()[:700]]
    x, at = P._laid(texts)
    bins, inside = P.entropy_bins(x), P._inside(x)
    assert inside.sum() == sum(max(0, len(t) - P.WINDOW + 1) for t in texts)
    for t, a in zip(texts, at.tolist(), strict=True):
        for i in range(len(t) - P.WINDOW + 1):
            w = t[i : i + P.WINDOW]
            want = (P._TOP - sum(w.count(c) * log2(w.count(c)) for c in set(w)) * P._ONE) * P.BINS / P._TOP
            assert inside[a + i] and abs(want - bins[a + i]) <= 1.01


def test_features_do_not_depend_on_neighbours():
    from leanrules.llm import fingerprints as P

    rnd = random.Random(4)
    texts = ["".join(rnd.choice("abcdefgh ") for _ in range(rnd.randint(0, 3000))).encode() for _ in range(60)]
    rank = P.rarity(P.entropy_counts(texts))
    together, alone = P.features(texts, rank), [P.features([t], rank)[0] for t in texts]
    assert all(np.array_equal(a, b) for a, b in zip(together, alone, strict=True))


def test_fingerprints(spark):
    from leanrules.llm.fingerprints import fingerprint_documents

    rnd = random.Random(6)
    texts = [" ".join("".join(rnd.choice("abcdefghij") for _ in range(rnd.randint(2, 9))) for _ in range(rnd.randint(1, 300))) for _ in range(120)]
    rows = [(i * 3 - 50, t) for i, t in enumerate(texts)] + [(10_000, ""), (10_001, None), (10_002, LONG), (10_003, texts[0]), (None, "last of all")]
    got = fingerprint_documents(odd_docs(spark, rows), rows_per_bucket=20).toPandas()
    assert len(got) == len(rows)
    order = sorted(rows, key=lambda r: (r[0] is None, -(r[0] or 0)))
    by = {None if r.doc_id != r.doc_id else int(r.doc_id): r for r in got.itertuples()}
    for k, (i, t) in enumerate(order):
        t, other = t or "", order[(k + 1) % len(order)][1] or ""
        edited = t[: len(t) - len(t) // 2] + other[: len(t) // 2]
        assert by[i].edited_sha256 == hashlib.sha256(edited.encode()).hexdigest() and by[i].n_chars == len(t)
        assert 0 <= by[i].near_edited <= 1 and 0 <= by[i].near_next <= 1
        if len(t) > 600 and len(other) > len(t):
            assert by[i].near_edited > by[i].near_next + 0.1
    assert by[-50].fingerprint == by[10_003].fingerprint
    assert fingerprint_documents(empty_docs(spark)).count() == 0
    assert fingerprint_documents(odd_docs(spark)).count() == 11
    assert fingerprint_documents(odd_docs(spark, [(1, "only")])).first().near_next == 1


# --- 8: neighbours --------------------------------------------------------------------------------------------------


def test_neighbours(spark):
    from leanrules.llm.neighbours import cosines, nearest

    rng = np.random.default_rng(0)
    v = rng.standard_normal((1200, 24)).astype(np.float32)
    v[10:40] = v[5]
    rows = [(i, x.tolist()) for i, x in enumerate(v)]
    odd = [(2000, None), (2050, [0.0] * 24), (2100, [float("nan")] + [1.0] * 23), (2150, [1.0, 2.0]), (None, [1.0] * 24), (2200, [None] + [1.0] * 23)]
    df = spark.createDataFrame([(i, x, 1.0, 2) for i, x in rows + odd], "vec_id long, embedding array<float>, score double, b int")
    got = nearest(df, block=300, query_block=7).toPandas()
    m = v.astype(float)
    hits = 0
    for q in range(0, 1200, 50):
        s = cosines(m[q], m)
        want = [int(i) for i in np.lexsort((np.arange(1200), -s)) if i != q][:5]
        mine = got[got.query_id == q].sort_values("rank")
        assert mine["rank"].tolist() == [1, 2, 3, 4, 5]
        assert np.array_equal(mine.score.to_numpy(), s[mine.vec_id.to_numpy()])
        hits += len(set(want) & set(mine.vec_id))
    assert hits / (24 * 5) >= 0.99 and set(got.query_id) == set(range(0, 1200, 50))


def test_neighbours_edges(spark):
    from leanrules.llm.neighbours import nearest

    kind = "vec_id long, embedding array<float>, label int"
    assert nearest(spark.createDataFrame([], kind)).count() == 0
    assert nearest(spark.createDataFrame([(0, [1.0, 0.0], 1)], kind)).count() == 0
    got = nearest(spark.createDataFrame([(0, [1.0, 0.0], 1), (2, [1.0, 1.0], 1), (1, [1.0, 1.0], 1)], kind)).orderBy("rank").collect()
    assert [(r.query_id, r["rank"], r.vec_id) for r in got] == [(0, 1, 1), (0, 2, 2)]


# --- 1: page text ---------------------------------------------------------------------------------------------------


def test_page_blocks():
    from leanrules.llm.extraction import page_blocks, settled

    page = """<html><head><title>T</title></head><body><header class="site-header"><a href=/>Home</a></header><div id="cookie-notice">Cookies</div><div class="sidebar">Side</div>
    <main><article class="post"><header>By &#88;</header><h1>Head &amp; line</h1><p>First &lt;p&gt; of   the <b>art</b>icle&nbsp;x.<p>Second<br>line.<!-- c --><ul><li>One<li>Two</ul><form><p>Mail</p></form>
    <aside>rel</aside><div class="ad">buy</div><script>if(a<b){"</p>"}</script></article></main><section id="comments"><article class="comment">I agree</article></section><footer>(c)</footer></body></html>"""
    assert settled(page_blocks(page), None, 6)[0] == "By X\n\nHead & line\n\nFirst <p> of the article x.\n\nSecond line.\n\nOne\n\nTwo"
    for broken in ("", "<", "<p", "</", "<!--", "<script>", "plain", "<p>a<p>b</div></div>", "<article><p>x"):
        page_blocks(broken)


def test_boilerplate_is_found_by_repetition(spark):
    from leanrules.llm.extraction import main_texts

    rnd = random.Random(8)
    own = [" ".join("".join(rnd.choice("abcdefghij") for _ in range(6)) for _ in range(60)) for _ in range(12)]
    junk = "read our latest offers today and save on every single order you place"
    rows = [(i, f"https://h.example/{i}", f"<body><div>{junk}</div><p>{t}</p><div>{junk} now</div></body>", i) for i, t in enumerate(own)]
    rows += [(50, "https://other.example/", f"<body><p>{own[0]}</p></body>", 1), (51, None, None, 1), (52, "x", "", 1), (53, "https://h.example/0", rows[0][2], 1), (None, "https://h.example/q", f"<article><p>{H.escape('<5 & more')}</p></article>", 1)]
    got = main_texts(spark.createDataFrame(rows, "page_id long, url string, html string, covered int")).collect()
    by = {r.page_id: r for r in got}
    assert len(got) == len(rows) and [by[i].text for i in range(12)] == own
    assert by[50].text == own[0] and by[51].text == by[52].text == "" and by[None].text == "<5 & more" and by[53].text == own[0]
    assert main_texts(spark.createDataFrame([], "page_id long, url string, html string")).count() == 0


def test_pages_of_like_text_keep_it(spark):
    from leanrules.llm.extraction import main_texts

    rnd = random.Random(9)
    word = lambda: "".join(rnd.choice("abcdefghij") for _ in range(6))
    text = [" ".join(word() for _ in range(n)) for n in (7, 12, 60, 15)]
    junk = "read our latest offers today and save on every single order you place"
    body = "".join(f"<p>{t}</p>" for t in text)
    other = [" ".join(word() for _ in range(60)) for _ in range(8)]
    # two pages of one text with other menus, and a host of eight pages of their own
    rows = [(k, f"https://h.example/{k}", f"<body><nav>menu {k} {word()}</nav><div>{junk}</div>{body}</body>") for k in (0, 1)]
    rows += [(10 + k, f"https://h.example/{k + 9}", f"<body><div>{junk}</div><p>{t}</p></body>") for k, t in enumerate(other)]
    # a phrase that two of many pages share is no boilerplate
    rows += [(20 + k, f"https://h.example/{k + 20}", f"<body><div>{junk}</div><p>{' '.join(word() for _ in range(40))}</p><p>as has been said here many times before</p></body>") for k in (0, 1)]
    by = {r.page_id: r.text for r in main_texts(spark.createDataFrame(rows, "page_id long, url string, html string")).collect()}
    assert by[0] == by[1] == "\n\n".join(text)
    assert [by[10 + k] for k in range(8)] == other
    assert by[20].endswith("\n\nas has been said here many times before") and junk not in by[20]


def test_repeated_runs_equal_a_count_of_all_substrings(spark):
    """Repeated runs inside and outside articles, by plain counting of token sequences; parts and the path without broadcast change nothing."""
    from collections import defaultdict

    from leanrules.llm.extraction import _sketch, _stream, main_texts, page_blocks, settled

    rnd = random.Random(12)
    word = lambda: "".join(rnd.choice("abcdefgh") for _ in range(4))
    common = [" ".join(word() for _ in range(rnd.choice((7, 11, 14)))) for _ in range(6)]
    rows = []
    for k in range(60):
        parts = [" ".join(word() for _ in range(rnd.randint(3, 25))) for _ in range(4)] + rnd.sample(common, rnd.randint(0, 3))
        rnd.shuffle(parts)
        inner = "".join(f"<p>{t}</p>" for t in parts)
        rows.append((k, f"https://h{min(k % 6, 2)}.example/{k}", f"<body><nav>go home {word()}</nav>{f'<article>{inner}</article>' if k % 2 else inner}</body>"))
    rows += [(60 + k, f"https://h0.example/{k}", rows[0][2].replace("home", "back")) for k in range(5)]
    seen, hosts = defaultdict(set), defaultdict(set)
    read = {}
    for k, url, page in rows:
        blocks, host = page_blocks(page), url.split("/")[2]
        tokens, sketch = _stream(blocks).split(), _sketch(blocks, 0, 6)
        read[k] = blocks, host, [tuple(tokens[a : a + 6]) for a in range(len(tokens) - 5)]
        hosts[host].add(sketch)
        for run in read[k][2]:
            seen[host, run].add(sketch)
    want = {k: settled(b, [a for a, run in enumerate(w) if len(seen[h, run]) >= max(3, 0.25 * len(hosts[h]))], 6) for k, (b, h, w) in read.items()}
    plain = {k: settled(b, None, 6)[0] for k, (b, _, _) in read.items()}
    assert sum(plain[k] != want[k][0] for k in plain if k % 2) > 5  # articles lose what repeats
    df = spark.createDataFrame(rows, "page_id long, url string, html string").repartition(5)
    for options in ({}, {"part_chars": 1_500}, {"part_chars": 1_500, "broadcast_rows": 0}):
        assert {r.page_id: (r.text, r.covered_tokens) for r in main_texts(df, **options).collect()} == want


def test_token_hashes_depend_on_tokens_alone(monkeypatch):
    from leanrules.llm import extraction

    rnd = random.Random(3)
    text = " ".join(rnd.choice(("a", "é", "ab", "ba", "long" * 30)) for _ in range(500))
    h = extraction._hashes(text)
    assert len(set(zip(text.split(" "), h.tolist(), strict=True))) == len(set(h.tolist())) == 5
    monkeypatch.setattr(extraction, "SLICE", 40)
    assert (extraction._hashes(text) == h).all() and len(extraction._hashes("")) == 0


# --- 10: masked LM --------------------------------------------------------------------------------------------------


def test_gradient():
    from leanrules.llm.masked_lm import Network

    rng = np.random.default_rng(0)
    net = Network(128, 4, shares=rng.random(128))
    line = rng.integers(0, 129, 60)
    line[20:24] = 128
    n = (line[2:-2] < 128).sum()
    g = net.gradient(line).copy()
    for i in [*rng.integers(0, len(g), 30), *np.argsort(-abs(g))[:30]]:
        was = net.flat[i]
        net.flat[i] = was + 1e-2
        up = -net.log_probs(line).sum() / n
        net.flat[i] = was - 1e-2
        down = -net.log_probs(line).sum() / n
        net.flat[i] = was
        assert abs((up - down) / 2e-2 - g[i]) < 3e-3


def test_probabilities_sum_to_one():
    from leanrules.llm.masked_lm import Network

    rng = np.random.default_rng(1)
    net = Network(128, 4, shares=rng.random(128))
    around = rng.integers(0, 129, 4)
    assert sum(np.exp(net.log_probs(np.array([*around[:2], k, *around[2:]]))[0]) for k in range(128)) == pytest.approx(1, abs=1e-5)


def test_lines_cover_texts_once():
    from leanrules.llm.masked_lm import Lines

    rng = np.random.default_rng(2)
    for length in (5, 7, 64, 10_000):
        texts = [rng.integers(0, 64, k).astype("<i2") for k in (3, 0, 1, 500, 2, 64, 0, 7)]
        lines = Lines(64, length)
        got = [line for t in texts for line in lines.add(t.tobytes())] + list(lines.rest())
        want = {tuple(np.r_[64, 64, t, 64, 64][k : k + 5]) for t in texts for k in range(len(t))}
        windows = [tuple(line[k : k + 5]) for line in got for k in range(len(line) - 4) if line[k + 2] != 64]
        assert len(windows) == sum(map(len, texts)) and set(windows) == want and [w[2] for w in windows] == [x for t in texts for x in t]


def test_training_goes_over_every_token(spark):
    from leanrules.llm.masked_lm import coded_texts, trained, vocabulary, word_counts

    texts = [None, "", "one", *(" ".join(f"w{(k * j) % 97}" for j in range(k * 40)) for k in range(1, 12)), *["one same text"] * 50]
    docs = odd_docs(spark, list(enumerate(texts))).repartition(3)
    words = vocabulary(word_counts(docs), 16, 4, 60)
    n = sum(len((t or "").split()) for t in texts)
    assert trained(coded_texts(docs, words), words).seen == n
    assert trained(coded_texts(docs, words), words, rounds=2, epochs=2, shard_tokens=100).seen == 2 * n
    assert trained(coded_texts(empty_docs(spark), words), words).seen == 0


def test_rare_words_keep_their_own_counts(spark):
    from leanrules.llm.masked_lm import masked_scores

    # of words with one ending, all but two not named: they differ by their own counts only
    rows = [(1, "the of rare-e the of"), (2, "the of seld-e the of"), (3, "rare-e " * 7), (4, "the of " * 50), (5, ""), (None, "the of seld-e the of")]
    got = {r.doc_id: r.log_prob for r in masked_scores(odd_docs(spark, rows), frequent=2, shared=1, named=2).collect()}
    assert got[1] - got[2] == pytest.approx(np.log(8 / 2), abs=0.003) and got[None] == pytest.approx(got[2], abs=1e-5) and got[5] == 0
    every = {r.doc_id: r.log_prob for r in masked_scores(odd_docs(spark, rows), frequent=2, shared=1, named=50).collect()}
    assert got == pytest.approx(every, abs=0.01)


def test_masked_scores_prefer_order(spark):
    from leanrules.llm.masked_lm import masked_scores

    rnd = random.Random(9)
    chain = {"a": "b", "b": "c", "c": "d", "d": "a"}

    def ordered(n):
        w = [rnd.choice("abcd")]
        while len(w) < n:
            w.append(chain[w[-1]] if rnd.random() < 0.9 else rnd.choice("abcd"))
        return w

    texts = [ordered(60) for _ in range(400)]
    rows = [(i, " ".join(w)) for i, w in enumerate(texts)] + [(1000 + i, " ".join(rnd.sample(w, len(w)))) for i, w in enumerate(texts[:100])] + [(2000, None), (2001, ""), (2002, "rare words only"), (0, rows_0 := " ".join(texts[0]))]
    got = masked_scores(odd_docs(spark, rows)).toPandas()
    by = got.groupby("doc_id").log_prob.first()
    assert len(got) == len(rows) and sum(by[i] > by[1000 + i] for i in range(100)) >= 97 and rows_0
    assert by[2000] == 0 and got[got.doc_id == 2000].mean_log_prob.isna().all() and np.ptp(got[got.doc_id == 0].log_prob) < 1e-3
    assert masked_scores(empty_docs(spark)).count() == 0


def test_masked_scores_beat_counts_on_held_out_text(spark):
    """With the query's own parameters, on the given documents: words of the held-out texts are counted, but the network trains without them."""
    from leanrules.llm.masked_lm import coded_texts, scores, trained, vocabulary, word_counts

    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet").select("doc_id", "text")
    counts = word_counts(docs).cache()
    words = vocabulary(counts, 3840, 256, 1_000_000)
    held = (F.crc32(F.col("text").cast("binary")) % 5 == 0)
    net = trained(coded_texts(docs.where(~held), words), words)
    got = scores(coded_texts(docs.where(held), words), net, words, counts).agg(F.sum("log_prob") / F.sum("n_tokens")).first()[0]
    of = {r.word: r.n for r in counts.collect()}
    from math import log

    from leanrules.llm.masked_lm import hashes

    total = sum(of.values())
    split = [r.text.encode().split() for r in docs.where(held).collect() if r.text]
    plain = sum(log(of[h] / total) for t in split for h in hashes(t).tolist()) / sum(map(len, split))
    print(f"held-out log-probability a word: counts {plain:.3f}, network {got:.3f}")
    assert got > plain + 0.3


def test_masked_scores_do_not_depend_on_partitions(spark):
    from leanrules.llm.masked_lm import masked_scores

    docs = spark.read.parquet("/root/testdata/sf0.001/documents.parquet").select("doc_id", "text")
    docs = docs.unionByName(docs.limit(1).withColumn("doc_id", F.explode(F.sequence(F.lit(900_000), F.lit(900_100)))))
    a, b = (masked_scores(docs.repartition(k), shard_tokens=20_000).toPandas().sort_values("doc_id").mean_log_prob.to_numpy() for k in (2, 16))
    assert len(a) == len(b) and np.nanmax(abs(a - b)) < 1e-6


# --- pipeline -------------------------------------------------------------------------------------------------------


def test_pipeline_stages(spark, tmp_path):
    pipeline = pytest.importorskip("corpus_pipeline")
    rnd = random.Random(10)
    words = ["the", "house", "river", "stone", "walks", "slowly", "green", "into", "and", "over", "of", "under"]
    rows, labels = [], []
    for i in range(400):
        w = [rnd.choice(words) for _ in range(rnd.randint(20, 80))]
        good = i % 5 != 0
        rows.append((i, " ".join(w).capitalize() + "." if good else " ".join(x.upper() + "!!" for x in w)))
        labels.append((i, int(good), 0)) if i % 2 else None
    rows += [(500, rows[1][1]), (501, rows[1][1]), (502, rows[2][1] + " token = abcdef0123456789"), (503, rows[3][1]), (503, rows[3][1]), (504, None), (505, "")]
    docs = odd_docs(spark, rows)
    docs.write.parquet(f"{tmp_path}/documents.parquet")
    spark.createDataFrame(labels, "doc_id long, quality int, toxic int").write.parquet(f"{tmp_path}/labels.parquet")
    columns = docs.columns
    for name, stage in pipeline.STAGES[:-1]:
        before, docs = docs, stage(spark, docs, str(tmp_path)).cache()
        assert docs.columns == columns, name
        ids = [r.doc_id for r in docs.select("doc_id").collect()]
        if name == "quality":
            kept = {i for i in ids if i < 400}
            assert len(kept & {i for i in range(400) if i % 5}) >= 310 and len(kept & {i for i in range(400) if i % 5 == 0}) <= 4
        if name == "near_duplicates":
            want = brute_components([(r.doc_id, r.text) for r in before.select("doc_id", "text").collect()], 5, 80)
            assert set(ids) == {i for i, n, c in want if n == 0 or i == c} and ids.count(503) <= 1 and 500 not in ids
        if name == "secrets":
            assert not docs.where("text like '%abcdef0123456789%'").count()
            assert docs.where("n_chars <> length(text)").count() == 0
        if name == "mixing":
            assert max(ids.count(i) for i in set(ids)) <= 2
    assert pipeline.STAGES[-1][1](spark, docs, str(tmp_path)).count() == docs.count()
    assert pipeline.run(spark, str(tmp_path)).count() == docs.count()
    for name, stage in pipeline.STAGES:
        assert stage(spark, empty_docs(spark), str(tmp_path)).count() == 0, name


def test_pipeline_decides_by_rows(spark, tmp_path):
    pipeline = pytest.importorskip("corpus_pipeline")
    rnd = random.Random(11)
    words = ["the", "house", "river", "stone", "walks", "slowly", "green", "into", "and", "over", "of", "under"]
    make = lambda good: (lambda w: " ".join(w).capitalize() + "." if good else " ".join(x.upper() + "!!" for x in w))([rnd.choice(words) for _ in range(40)])
    rows = [(i, make(i % 5 != 0)) for i in range(400)]
    # null ids, and one id on several rows: clean and rejected texts
    rows += [(None, make(k % 2)) for k in range(40)] + [(1000, make(k % 2)) for k in range(40)]
    docs = odd_docs(spark, rows)
    spark.createDataFrame([(i, int(i % 5 != 0), 0) for i in range(400) if i % 2], "doc_id long, quality int, toxic int").write.parquet(f"{tmp_path}/labels.parquet")
    kept = [(r.doc_id, r.text) for r in pipeline.quality(spark, docs, str(tmp_path)).select("doc_id", "text").collect()]
    for i in (None, 1000):
        texts = [t for j, t in kept if j == i]
        assert sum("!!" not in t for t in texts) >= 16 and sum("!!" in t for t in texts) <= 2

    # a source takes no more than its target, though its rows share an id
    from leanrules.llm.mixing import mix_single_sources

    rows = [(None, make(True)) for _ in range(60)] + [(i, make(True)) for i in (1, 2, 2, 4, 5) for _ in range(12)] + [(4, "one same row")] * 5
    docs = odd_docs(spark, rows)
    want = {r.size_of: r.taken for r in mix_single_sources(docs, keep=["source"]).groupBy(F.col("source").alias("size_of")).agg(F.sum("taken").alias("taken")).collect()}
    got = {}
    for r in pipeline.mixed(spark, docs, str(tmp_path)).select("source", "text").collect():
        got[r.source] = got.get(r.source, 0) + len(r.text.split())
    assert got == {k: v for k, v in want.items() if v}


def test_near_duplicates_keep_one_row_of_each_group(spark, tmp_path):
    pipeline = pytest.importorskip("corpus_pipeline")
    rnd = random.Random(12)
    a, b, c, d, e = (" ".join("".join(rnd.choice("abcdefgh") for _ in range(5)) for _ in range(40)) for _ in range(5))
    # one id on texts of different groups; copies without ids; an id that is linked to a smaller one and stands for another group
    rows = [(7, a), (7, b), (3, a), (7, c), (None, d), (None, d), (None, d + " more"), (None, c), (9, e), (9, e), (9, None), (9, None), (None, "")]
    got = pipeline.near_duplicates(spark, odd_docs(spark, rows), str(tmp_path))
    got = [(r.doc_id, r.text) for r in got.collect()]
    texts = [(i, t) for i, t in got if i is not None and t]
    assert sorted(texts) == sorted([(3, a), (7, b), (7, c), (9, e)])
    assert len([1 for i, t in got if i is None and t]) == 1 and got.count((9, None)) == 2 and got.count((None, "")) == 1


# --- queries --------------------------------------------------------------------------------------------------------


def test_every_operator_has_a_query():
    from leanrules.llm.queries import QUERIES

    assert sorted(int(n[2:].split("_")[0]) for n in QUERIES) == list(range(1, 11))


def test_tests_of_attributes_are_kept_and_bounded():
    from leanrules.llm import extraction as E

    E._attributed_chrome.cache_clear()
    for long in ("", " data-x='" + "y" * 1_000 + "'"):
        for attributes, outside, inside in ((" class='sidebar'", True, False), (" CLASS=share", True, True), (" href='/a'", False, False), (" style='display: none'", True, True), (" Role=banner", True, True)):
            for _ in range(2):
                assert (E._chrome("div", attributes + long, False), E._chrome("div", attributes + long, True)) == (outside, inside)
        assert E._container("div", " class='post-body'" + long) == 1 and E._container("section", " role=article" + long) == 3
    kept = E._attributed_chrome.cache_info()
    assert kept.currsize == 8 and kept.hits == 8
