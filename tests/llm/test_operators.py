"""The corpus operators against SQL, brute force, round trips and held-out accuracy."""

import hashlib
import math
import random
import string
from collections import Counter
from itertools import combinations

import numpy as np
import pyarrow as pa
import pytest
from hdvec import _tokenizer_assets
from pyspark.sql import functions as F

from hdvec.llm import bpe, common, decontaminate, exact_dedup, langid, license_scan, line_dedup, lm_score, simhash, substring, warc
from hdvec.llm import queries as Q
from tests import oracle

LOW = str.maketrans(string.ascii_uppercase, string.ascii_lowercase)


@pytest.fixture(scope="module")
def docs(spark, sf):
    return spark.read.parquet(f"{sf}/documents.parquet")


@pytest.fixture(scope="module")
def texts(docs):
    return {r[0]: r[1] for r in docs.select("doc_id", "text").collect()}


@pytest.mark.parametrize("name", sorted(Q.ORACLES))
def test_matches_sql(spark, sf, name):
    oracle.check(spark, sf, name, Q.queries()[name], Q.ORACLES[name])


def test_ten_operators():
    assert sorted(int(n[2:].split("_")[0]) for n in Q.queries()) == list(range(1, 11))


def small(spark, rows, ddl="doc_id long, text string"):
    return spark.createDataFrame(rows, ddl)


# --- special inputs, all operators ---------------------------------------------------------

LONG = " ".join(random.Random(1).choices(["alpha", "beta", "gamma", "delta", "epsilon", "zeta"], k=60_000))
ODD = [(1, None), (2, ""), (3, " \n\t "), (4, "one"), (5, "one two"), (6, LONG), (7, LONG), (None, "no id here at all"), (None, None), (9, "Same line\nSame next\nend"), (9, "Same line\nSame next\nend"), (10, "Same line\nSame next\nother"), (11, "été \U0001f600 中文 x\x1cy\x85z"), (12, "12 34 !!")]
EXTRA = "doc_id long, text string, lang string, source string, n_chars long, kept boolean, run int, digest string, block long, h long, fp long, component long, node long, bucket int, term string, n long, keep_id long, _drop long, pos int, line int"


@pytest.fixture(scope="module")
def odd(spark):
    rows = [(i, t, "en" if k % 2 else None, None, None, None, 1, "x", 2, 3, 4, 5, 6, 7, "t", None, 8, 9, 1, 2) for k, (i, t) in enumerate(ODD)]
    return spark.createDataFrame(rows, EXTRA)


def tokenizer():
    return _tokenizer_assets.path(Q.RANKS), _tokenizer_assets.PATTERN


OPS = {
    "license": (lambda d: license_scan.license_scan(d), None),
    "lm": (lambda d: lm_score.lm_scores(d), len(ODD)),
    "lines": (lambda d: line_dedup.line_dedup(d), len(ODD)),
    "simhash": (lambda d: simhash.simhash_dedup(d), len(ODD)),
    "langid": (lambda d: langid.identify(d), len(ODD)),
    "exact": (lambda d: exact_dedup.exact_dedup(d), len(ODD)),
    "bpe": (lambda d: bpe.encode_decode(d, *tokenizer()), len(ODD)),
    "substring": (lambda d: substring.substring_dedup(d), len(ODD)),
}


@pytest.mark.parametrize("name", sorted(OPS))
def test_odd_rows_and_empty_tables(odd, name):
    op, rows = OPS[name]
    found = op(odd).collect()
    assert rows is None or len(found) == rows
    assert op(odd.limit(0)).count() == 0


def test_odd_rows_have_their_stated_values(odd):
    by = {n: {} for n in OPS}
    for name, (op, _) in OPS.items():
        for r in op(odd).collect():
            by[name].setdefault(r["doc_id"], []).append(r.asDict())
    nothing = hashlib.sha256(b"").hexdigest()
    assert not by["license"]
    assert all(r["n_words"] == 0 and r["log_score"] == 0 and r["mean_log"] is None for i in (1, 2, 3) for r in by["lm"][i]) and by["lm"][4][0]["n_words"] == 1
    assert by["lm"][9][0] == by["lm"][9][1] and sorted(r["n_words"] for r in by["lm"][None]) == [0, 5]
    lines = by["lines"]
    assert lines[1][0]["kept"] is None and lines[1][0]["n_lines"] == 0 and lines[3][0]["kept"] == " \n\t " and lines[3][0]["n_deleted"] == 0
    assert [r["n_deleted"] for r in lines[9]] == [0, 0] and lines[10][0]["kept"] == "other" and [tuple(x) for x in lines[10][0]["runs"]] == [(0, 2)]
    assert all(r["n_deleted"] == 0 for r in lines[None])
    for i in (1, 2, 3):
        assert by["simhash"][i][0]["fingerprint"] == "0" * 16 and by["simhash"][i][0]["component_id"] == 1
        assert (by["langid"][i][0]["lang_pred"], by["langid"][i][0]["score"]) == ("und", 0.0)
        assert by["bpe"][i][0]["decoded"] == (dict(ODD)[i] or "")
    assert by["simhash"][6][0]["component_id"] == by["simhash"][7][0]["component_id"] == 6 and by["langid"][12][0]["lang_pred"] == "und"
    assert [by["exact"][i][0]["keep_id"] for i in (1, 2, 3, 6, 7, 9)] == [2, 2, 3, 7, 7, 9] and by["exact"][1][0]["group_size"] == 3 and by["exact"][9][0]["group_size"] == 2
    assert not by["exact"][1][0]["kept"] and by["exact"][2][0]["kept"] and by["exact"][2][0]["text_sha256"] == nothing
    assert (by["bpe"][1][0]["n_tokens"], by["bpe"][1][0]["ids_sha256"]) == (0, nothing) and by["bpe"][11][0]["decoded"] == dict(ODD)[11]
    assert by["substring"][6][0]["n_removed"] == 0 and by["substring"][7][0]["n_removed"] == by["substring"][7][0]["n_words"] == 60_000
    assert by["substring"][1][0]["kept_sha256"] == nothing and [r["n_removed"] for r in by["substring"][9]] == [0, 0]


@pytest.mark.parametrize("stage", [langid.keep_known, exact_dedup.keep_one, simhash.keep_one])
def test_stages_keep_columns(odd, stage):
    kept = stage(odd)
    assert kept.columns == odd.columns and kept.count() <= odd.count()
    assert stage(odd.limit(0)).count() == 0


CLASH = [(None, "alpha beta gamma delta epsilon words here now"), (None, "same text with words in it and more"), (5, "Same text with words in it and more"), (None, None), (7, "123 456"), (7, "clean words that nobody repeats at all"), (7, "near one two three four five six"), (3, "near one two three four five six"), (8, "one passage of the benchmark stands here"), (8, "123 456"), (None, "one passage of the benchmark stands here")]


def test_stages_judge_rows_not_ids(spark):
    """Rows with null or repeated ids go by their own text."""
    d = spark.createDataFrame([(i, t, "en", [k], {"k": k}) for k, (i, t) in enumerate(CLASH)], "doc_id long, text string, lang string, a array<int>, m map<string,int>")
    bench = small(spark, [(1, "one passage of the benchmark stands here")], "item_id long, text string")

    def left(kept):
        return sorted(r["a"][0] for r in kept.collect())

    assert left(langid.keep_known(d)) == [0, 1, 2, 5, 6, 7, 8, 10]
    assert left(exact_dedup.keep_one(d)) == [0, 2, 3, 5, 6, 8, 9]
    assert left(simhash.keep_one(d)) == [0, 2, 3, 4, 5, 7, 8]
    for limit in (1 << 20, 0):
        assert left(decontaminate.keep_clean(d, bench, max_shared_bytes=limit)) == [0, 1, 2, 3, 4, 5, 6, 7, 9]


def test_decontaminate_odd_rows(spark, odd):
    bench = small(spark, [(1, None), (2, ""), (3, "one two"), (4, "alpha beta gamma delta epsilon zeta alpha"), (None, "no id here at all"), (4, "x")], "item_id long, text string")
    for limit in (1 << 20, 0):
        got = {(r[0], r[1]) for r in decontaminate.decontaminate(odd, bench, max_shared_bytes=limit).where("item_id is not null and doc_id is not null").collect()}
        assert (5, 3) in got and not {i for i, _ in got} & {1, 2, 3, 4}
    assert decontaminate.decontaminate(odd, bench.limit(0)).count() == 0
    assert decontaminate.decontaminate(odd.limit(0), bench).count() == 0
    assert decontaminate.keep_clean(odd, bench).columns == odd.columns


def test_warc_odd_rows(spark):
    body = "x" * 1500
    rows = [(1, "http://a", body, "k"), (2, None, body, None), (3, "u", None, "k"), (4, "u", "", "k"), (None, "u", "y" * 2000, "k"), (5, "u", "é" * 999, "k"), (6, "u", "é" * 999, "k"), (7, "u", "s", "k"), (8, "u", "s", "k"), (2, None, body, None), (9, "a\r\nb", "WARC/1.1\r\n\r\n", "k")]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string, digest string")
    got = warc.read_bundles(warc.write_bundles(pages, bundle_bytes=3000)).collect()
    assert len(got) == len(rows)
    by = {r["page_id"]: r for r in got}
    assert by[1]["refers_to"] == 2 and by[1]["record_type"] == "revisit" and by[2]["record_type"] == "response"
    assert by[5]["refers_to"] == 6 and by[7]["record_type"] == by[8]["record_type"] == "response"
    assert by[1]["payload_digest"] == hashlib.sha1(body.encode()).hexdigest() and by[1]["payload_bytes"] == 1500
    assert by[3]["payload_bytes"] == 0 and by[None]["payload_bytes"] == 2000
    assert warc.read_bundles(warc.write_bundles(pages.limit(0))).count() == 0


def test_warc_random_access(spark, sf, tmp_path):
    pages = spark.read.parquet(f"{sf}/pages.parquet")
    bundles = warc.write_bundles(pages, bundle_bytes=100_000)
    want = {r[0]: r[1] for r in pages.select("page_id", "html").collect()}
    got = warc.lookup(bundles, spark.createDataFrame([(3,), (17,), (10**9,)], "record_id long")).collect()
    assert sorted(r[0] for r in got) == [3, 17]
    for key, data in got:
        (head, block), = warc.parse(bytes(data))
        assert head["WARC-Record-ID"] == f"<urn:page:{key}>" and block.decode() == want[key]
    saved = warc.save_bundles(bundles, str(tmp_path / "out")).collect()
    first = open(saved[0][0], "rb").read()
    assert len(first) == saved[0][1] and sum(1 for _ in warc.read_bundle(first)) > 0


# --- kernels -----------------------------------------------------------------------------------


def test_word_hashes_depend_on_words_only():
    rng = random.Random(2)
    a = [("".join(rng.choices("abcé", k=rng.randint(1, 9)))) for _ in range(3000)]
    h = common.words((" \n".join(a) + " ").encode())[0]
    seen = {}
    for w, x in zip(a, h.tolist()):
        assert seen.setdefault(w, x) == x
    assert len(set(seen.values())) == len(seen)
    common.HASH_BLOCK, keep = 64, common.HASH_BLOCK
    try:
        assert (common.words((" \n".join(a) + " ").encode())[0] == h).all()
        g = common.gram_hashes(h, 5)
    finally:
        common.HASH_BLOCK = keep
    assert (common.gram_hashes(h, 5) == g).all() and len(g) == len(h) - 4


def test_pack_round_trip():
    for dtype in (np.uint32, np.int64, np.uint64):
        a = np.random.default_rng(0).integers(0, 1 << 30, 1000).astype(dtype)
        assert (common.unpack(common.pack(a), dtype) == a).all()
        assert len(common.unpack(common.pack(a[:0]), dtype)) == 0


# --- brute force ---------------------------------------------------------------------------


def test_exact_dedup(docs, texts):
    best, size = {}, Counter()
    for i, t in texts.items():
        k = t.translate(LOW)
        best[k] = max(best.get(k, i), i)
        size[k] += 1
    for fan_in in (2, 8):
        got = exact_dedup.exact_dedup(docs.repartition(7), fan_in=fan_in).collect()
        assert all(r["keep_id"] == best[texts[r["doc_id"]].translate(LOW)] and r["group_size"] == size[texts[r["doc_id"]].translate(LOW)] for r in got)


def test_exact_dedup_is_native(docs):
    plan = exact_dedup.merge_runs(exact_dedup.digests(docs))._jdf.queryExecution().toString()
    assert not any(x in plan for x in ("Python", "Arrow", "Pandas"))
    physical = exact_dedup.merge_runs(exact_dedup.digests(docs.repartition(20)), fan_in=2)._jdf.queryExecution().executedPlan().toString()
    assert physical.count("Window [") >= 5 and physical.count("Sort [run") >= 5 and physical.count("HashAggregate(") == 2  # these two form the first runs


def test_no_letter_is_und(spark):
    model = langid.train([("ja nein und", "de"), ("yes no and", "en")])
    rows = [(1, "\u00bd \u00b2 \u2460 \u00b3"), (2, "\u2167 12 _ \u0664"), (3, "\u00e9 \u00bd"), (4, None)]
    got = {r["doc_id"]: (r["lang_pred"], r["score"]) for r in langid.identify(small(spark, rows), model).collect()}
    assert got[1] == got[2] == got[4] == ("und", 0.0) and got[3][0] in ("de", "en")


def test_equal_sha1_alone_makes_no_revisit(spark):
    rows = spark.createDataFrame([(1, "a" * 1200), (2, "b" * 1200), (3, "a" * 1200)], "page_id long, html string")
    assert {(r[0], r[4]) for r in warc.revisits(rows, "page_id", "html", 1000).collect()} == {(1, 3)}
    assert "sha256" in warc.revisits(rows, "page_id", "html", 1000).columns


def test_simhash(spark, docs, texts):
    import xxhash

    got = {r[0]: r for r in simhash.simhash_dedup(docs).collect()}
    for i, t in texts.items():
        w = t.translate(LOW).encode().split()
        grams = [b" ".join(w[k : k + 3]) for k in range(max(1, len(w) - 2))] if w else []
        h = [xxhash.xxh64_intdigest(g, 42) for g in grams]
        bits = sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h)) if h else 0
        assert got[i]["fingerprint"] == f"{bits:016x}"
    fp = {i: int(got[i]["fingerprint"], 16) for i in texts}
    comp = components(fp, {(i, j) for i in fp for j in fp if i < j and (fp[i] ^ fp[j]).bit_count() <= 2})
    assert {i: r["component_id"] for i, r in got.items()} == comp and len(set(comp.values())) < len(comp)


def test_anchor_covering_loses_no_link(spark):
    rng = random.Random(4)
    base = [rng.getrandbits(64) for _ in range(60)]
    fps = {x ^ sum(1 << b for b in rng.sample(range(64), k)) for x in base for k in (0, 1, 2, 3, 4)} | {0, 1, 3, 7, (1 << 64) - 1}
    signed = sorted(x - (1 << 64) if x >> 63 else x for x in fps)
    want = {(a, b) for a in signed for b in signed if a < b and ((a ^ b) & ((1 << 64) - 1)).bit_count() <= 2}
    got = simhash.close_pairs(spark.createDataFrame([(x,) for x in signed], "fp long")).collect()
    assert {tuple(r) for r in got} == want and len(got) == len(want)


def test_golay_code_is_perfect():
    table = simhash.error_patterns()
    assert all(len(row[0]) == 1 for row in table)
    assert sum(len(x) for row in table for x in row) == 44552


def test_language_id_on_held_out(docs):
    rows = langid.identify(docs).join(docs.select("doc_id", "lang"), "doc_id").where("held_out").collect()
    assert len(rows) > 20 and sum(r["lang_pred"] == r["lang"] for r in rows) >= 0.95 * len(rows)
    assert all(0 <= r["score"] <= 1 for r in rows)


def test_language_id_labels_switched_text(docs):
    model = langid.fit(docs)
    words = langid.label_words(model, ["the and that of was der und nicht ist auch"])[0]
    assert [w[1] for w in words[:5]] == ["en"] * 5 and [w[1] for w in words[6:]] == ["de"] * 4
    assert langid.label_words(model, ["12 !"]) == [[]]


def test_line_dedup_sorts_into_partitions_of_bounded_rows(spark, monkeypatch):
    """A Python task holds a sorted partition; Spark put all suffixes into one before, as they are few bytes."""
    monkeypatch.setattr(line_dedup, "ROWS", 256, raising=False)
    text = lambda i: "\n".join(f"line {(i % 7) * 40 + j}" for j in range(40))
    docs = small(spark, [(i, text(i)) for i in range(70)])
    keys, _ = line_dedup.suffix_keys(common.materialise(line_dedup.lines_of(docs), "lines"))
    sizes = [r["count"] for r in line_dedup.common_prefixes(keys, 2).groupBy("pid").count().collect()]
    assert sum(sizes) == 2800 and max(sizes) <= 1024
    got = {r["doc_id"]: r["n_deleted"] for r in line_dedup.line_dedup(docs).collect()}
    assert got == {i: 0 if i < 7 else 40 for i in range(70)}


def test_langid_labels_a_bounded_number_of_words_at_once(spark, monkeypatch):
    """All texts of a 2 MB block were labelled at once before, 393,216 words here."""
    rows, seen, marginals = [(f"ja nein und {i} " * 2048, "de") for i in range(64)], [], langid.marginals
    monkeypatch.setattr(langid, "marginals", lambda e, lengths, a: (seen.append(len(e)), marginals(e, lengths, a))[1])
    monkeypatch.setattr(common, "TaskContext", type("", (), {"get": classmethod(lambda c: c), "partitionId": staticmethod(lambda: 0)}))
    batch = pa.RecordBatch.from_pylist([{"doc_id": i, "text": t.encode()} for i, (t, _) in enumerate(rows)])
    model = type("", (), {"value": langid.train([("ja nein und", "de"), ("yes no and", "en")])})
    assert [x for out in langid._predict([batch], model) for x in out.column(1).to_pylist()] == ["de"] * 64
    assert sum(seen) == 64 * 3 * 2048 and max(seen) <= 1 << 16


def test_langid_learns_from_short_texts(spark):
    english, german = "the cat sat on the mat and was happy", "der hund und die katze sind nicht mehr hier"
    rows = [(i, english if i % 2 else german, "en" if i % 2 else "de") for i in range(40)]
    got = {r[0]: r[1] for r in langid.identify(small(spark, rows, "doc_id long, text string, lang string")).select("doc_id", "lang_pred").collect()}
    assert all(got[i] == lang for i, _, lang in rows)
    one = langid.train([("ja", "en"), ("nein", "de")])
    assert one["labels"] == ["de", "en"] and [w[0][1] for w in langid.label_words(one, ["ja", "nein"])] == ["en", "de"]


def test_marginals_match_plain_forward_backward():
    rng = np.random.default_rng(3)
    lengths, a = np.array([1, 5, 64, 65, 200, 129]), rng.normal(size=(3, 3))
    e = rng.normal(size=(int(lengths.sum()), 3))
    got, at = langid.marginals(e, lengths, a), 0
    for n in lengths:
        x, t = np.exp(e[at : at + n]), np.exp(a)
        alpha, beta = np.ones((n, 3)), np.ones((n, 3))
        alpha[0] = (np.ones(3) @ t) * x[0]
        for i in range(1, n):
            alpha[i] = (alpha[i - 1] @ t) * x[i]
            alpha[i] /= alpha[i].sum()
        for i in range(n - 2, -1, -1):
            beta[i] = t @ (x[i + 1] * beta[i + 1])
            beta[i] /= beta[i].sum()
        p = alpha * beta
        assert np.allclose(got[at : at + n], p / p.sum(1, keepdims=True))
        at += n


def test_byte_bpe_equals_library(spark, docs, texts):
    import tiktoken

    path, pattern = tokenizer()
    enc = tiktoken.Encoding("own", pat_str=pattern, mergeable_ranks=bpe.load_ranks(path), special_tokens={})
    extra = ["  two  spaces \n\n x's I'LL don't", "中文\U0001f600\U0001f600 éè", "a\x1cb\x1d \x85 c d　e", "<|endoftext|>", "\t\t\tx   ", "1234567890 12", LONG[:5000]]
    rows = list(texts.items()) + [(10_000 + i, t) for i, t in enumerate(extra)]
    got = {r["doc_id"]: r for r in bpe.encode_decode(small(spark, rows), path, pattern).collect()}
    for i, t in rows:
        ids = enc.encode_ordinary(t)
        assert got[i]["ids"] == ids and got[i]["decoded"] == t and got[i]["n_tokens"] == len(ids), t[:50]
        assert got[i]["ids_sha256"] == hashlib.sha256(np.array(ids, "<u4").tobytes()).hexdigest()
        assert got[i]["decoded_sha256"] == hashlib.sha256(t.encode()).hexdigest()


def test_lm_scores(docs, texts):
    counts = Counter(tuple(w[k : k + n]) for w in (t.translate(LOW).split() for t in texts.values()) for n in (1, 2, 3) for k in range(len(w) - n + 1))
    total = sum(len(t.split()) for t in texts.values())
    for r in lm_score.lm_scores(docs, block_bytes=50_000).collect():
        w, s = texts[r["doc_id"]].translate(LOW).split(), 0.0
        for k in range(len(w)):
            n, f = min(3, k + 1), 1.0
            while n > 1 and counts[tuple(w[k - n + 1 : k + 1])] < 2:
                n, f = n - 1, f * 0.4
            g = tuple(w[k - n + 1 : k + 1])
            s += math.log(f * counts[g] / (total if n == 1 else counts[g[:-1]]))
        assert abs(s - r["log_score"]) < 1e-6 and r["n_words"] == len(w)


def test_scores_by_join_with_the_count_table(spark, docs, texts):
    counts = common.materialise(lm_score.count_table(docs, block_bytes=30_000))
    table = {r[0]: r[1] for r in counts.collect()}
    assert len(table) == counts.count() and table[0] == sum(len(t.split()) for t in texts.values())
    want = {r[0]: r for r in lm_score.lm_scores(docs).collect()}
    for r in lm_score.score_against(docs, counts).collect():
        w = want[r["doc_id"]]
        assert (r["n_words"], r["n_backoff"]) == (w["n_words"], w["n_backoff"]) and abs(r["log_score"] - w["log_score"]) < 1e-6
    odd = {r["doc_id"]: r for r in lm_score.score_against(small(spark, [(1, None), (2, " "), (3, "neverseenword")]), counts).collect()}
    assert odd[1]["n_words"] == odd[2]["n_words"] == 0 and odd[1]["mean_log"] is None
    assert abs(odd[3]["log_score"] + math.log(table[0])) < 1e-9


@pytest.mark.parametrize("window", [50, 12])
def test_substring_dedup(spark, docs, texts, window):
    first = {}
    split = {i: t.encode().split() for i, t in texts.items()}
    for i, w in split.items():
        for k in range(len(w) - window + 1):
            g = tuple(w[k : k + window])
            first[g] = min(first.get(g, i), i)
    for r in substring.substring_dedup(docs, window=window, gram=5).collect():
        w = split[r["doc_id"]]
        gone = set()
        for k in range(len(w) - window + 1):
            if first[tuple(w[k : k + window])] < r["doc_id"]:
                gone.update(range(k, k + window))
        kept = b" ".join(x for k, x in enumerate(w) if k not in gone)
        assert (r["n_words"], r["n_removed"], r["kept"]) == (len(w), len(gone), kept.decode())


def test_substring_dedup_in_calls_equals_one_call(spark, docs):
    passage = " ".join(f"w{k}" for k in range(80))
    index = substring.FingerprintIndex(spark)
    assert [substring.substring_dedup(small(spark, [(i, passage)]), index=index).first()["n_removed"] for i in (1, 2)] == [0, 80]
    assert substring.substring_dedup(small(spark, [(2, "x " + passage + " y"), (0, passage)]), index=index).select("n_removed").collect() == [(80,), (80,)]
    whole = {r[0]: tuple(r) for r in substring.substring_dedup(docs).collect()}
    index, parts, cuts = substring.FingerprintIndex(spark), {}, [0, 70, 71, 150, 10**9]
    for lo, hi in zip(cuts, cuts[1:]):
        parts |= {r[0]: tuple(r) for r in substring.substring_dedup(docs.where((F.col("doc_id") >= lo) & (F.col("doc_id") < hi)), index=index).collect()}
    assert parts == whole and any(r[2] for r in whole.values()) and len(index.calls) == 4


def test_fingerprint_index_compacts_and_keeps_history(spark):
    index = substring.FingerprintIndex(spark, fan_in=2)
    batches = [[(1, 10), (2, 10)], [(2, 20), (3, 21)], [(3, 30), (4, 31)], [(1, 40)]]
    seen = []
    for b in batches:
        seen.append({r["h"]: (r["lo"], r["hi"], r["n"]) for r in index.add(spark.createDataFrame(b, "h long, doc_id long")).collect()})
    assert seen[1] == {2: (10, 20, 2), 3: (21, 21, 1)} and seen[2][3] == (21, 30, 2) and seen[3] == {1: (10, 40, 2)}
    assert len(index.runs) <= 2


@pytest.mark.parametrize("k", [1, 2, 3, 4, 5])
def test_line_dedup(spark, k):
    rng = random.Random(k)
    rows = [(i, "\n".join(rng.choices(["a", "b", "c", "d", ""], k=rng.randint(0, 14)))) for i in range(40)]
    seqs = {i: [(x, n) for n, x in enumerate(t.split("\n")) if x] for i, t in rows}
    first = {}
    for i, s in seqs.items():
        for p in range(len(s) - k + 1):
            g = tuple(x for x, _ in s[p : p + k])
            first[g] = min(first.get(g, (i, p)), (i, p))
    got = {r["doc_id"]: r for r in line_dedup.line_dedup(small(spark, rows), min_lines=k).collect()}
    for i, t in rows:
        s, gone = seqs[i], set()
        for p in range(len(s) - k + 1):
            if first[tuple(x for x, _ in s[p : p + k])] != (i, p):
                gone.update(n for _, n in s[p : p + k])
        assert got[i]["n_deleted"] == len(gone), (i, k)
        assert got[i]["kept"] == ("\n".join(x for n, x in enumerate(t.split("\n")) if n not in gone) if gone else t)


def test_line_runs_are_intervals_of_the_suffix_array(spark):
    """A run longer than ``min_lines`` is one interval; ids that stand on several texts keep their own lines."""
    run = [f"line {k}" for k in range(9)]
    rows = [(1, "\n".join(["x", *run, "y"])), (2, "\n".join(["p", "", *run[:4], "  ", *run[4:], "q"])), (3, "\n".join(run[2:7])), (5, "A\nB\nq1"), (4, "A\nB"), (5, "keep1\nkeep2\nkeep3"), (6, "alpha\r\nbeta\t\ngamma"), (7, "alpha\nbeta"), (5, "A\nB\nq1"), (None, "A\nB")]
    got = {(r["doc_id"], r["kept"]): r for r in line_dedup.line_dedup(small(spark, rows)).collect()}
    assert [tuple(x) for x in got[2, "p\n\n  \nq"]["repeats"]] == [(2, 9)] and [tuple(x) for x in got[2, "p\n\n  \nq"]["runs"]] == [(2, 4), (7, 5)]
    assert [tuple(x) for x in got[3, ""]["repeats"]] == [(0, 5)]
    assert (5, "q1") in got and (5, "keep1\nkeep2\nkeep3") in got and (4, "A\nB") in got and (None, "A\nB") in got
    assert (6, "alpha\r\nbeta\t\ngamma") in got and (7, "") in got


def test_longest_earlier_repeats_by_brute_force(spark):
    rng = random.Random(11)
    rows = [(i, "\n".join(rng.choices("abc", k=rng.randint(0, 12)))) for i in range(25)] + [(90, "\n".join(["a"] * 40)), (91, "\n".join(["a"] * 35 + ["b"])), (92, "\n".join("abcd" * 9)), (93, "\n".join("abcd" * 9))]
    seqs = {i: t.split("\n") if t else [] for i, t in rows}
    want, at = {}, [(i, p) for i in seqs for p in range(len(seqs[i]))]
    for i, p in at:
        best = 0
        for j, q in at:
            if (j, q) < (i, p):
                n = 0
                while p + n < len(seqs[i]) and q + n < len(seqs[j]) and seqs[i][p + n] == seqs[j][q + n]:
                    n += 1
                best = max(best, n)
        if best >= 2:
            want[i, p] = best
    keys, places = line_dedup.suffix_keys(common.materialise(line_dedup.lines_of(small(spark, rows).repartition(5))))
    for parts in (1, 40):
        array = line_dedup.common_prefixes(keys, 2)
        array = array.withColumn("pid", F.expr(f"(row_number() over (order by idx) - 1) div {len(at) // parts + 1}"))
        assert {(r.doc_id, r.pos): r.n_lines for r in line_dedup.repeats(common.materialise(array), places, 2).collect()} == want


def test_tiling_catches_reordered_passages(spark):
    item = "one two three four five six seven eight nine ten eleven twelve thirteen fourteen fifteen sixteen"
    w = item.split()
    docs = small(spark, [(1, "x " + " ".join(w[8:] + ["y"] + w[:8]) + " z"), (2, "one two three four five and nothing more of it"), (3, item.upper().replace(" ", ", ")), (4, " ".join(reversed(w)))])
    bench = small(spark, [(7, item)], "item_id long, text string")
    got = {r["doc_id"]: r for r in decontaminate.decontaminate(docs, bench, coverage=0.0).collect()}
    assert got[1]["coverage"] == got[3]["coverage"] == 1.0 and len(got[1]["tiles"]) == 2 and len(got[3]["tiles"]) == 1
    assert got[2]["coverage"] == 5 / 16 and 4 not in got
    assert {r["doc_id"] for r in decontaminate.decontaminate(docs, bench).collect()} == {1, 3}


def test_tiles_match_greedy_search():
    rng = random.Random(9)
    for _ in range(60):
        doc, item = np.array(rng.choices(range(4), k=40)), np.array(rng.choices(range(4), k=14))
        hits = [(d, i) for d in range(38) for i in range(12) if (doc[d : d + 3] == item[i : i + 3]).all()]
        got = decontaminate.tiles(doc, item, hits, 3)
        free_d, free_i, want = np.ones(40, bool), np.ones(14, bool), []
        while True:
            best = (2, 0, 0)
            for i in range(14):
                for d in range(40):
                    n = 0
                    while i + n < 14 and d + n < 40 and doc[d + n] == item[i + n] and free_d[d + n] and free_i[i + n]:
                        n += 1
                    if n > best[0]:
                        best = (n, i, d)
            n, i, d = best
            if n < 3:
                break
            want.append((d, i, n))
            free_d[d : d + n] = free_i[i : i + n] = False
        assert sorted(t[2] for t in got) == sorted(t[2] for t in want)
        assert all((doc[d : d + n] == item[i : i + n]).all() for d, i, n in got)


def test_decontaminate_by_brute_force(spark):
    """Greedy tiling on words of every document against every item, without hashes or seeds."""
    rng = random.Random(21)
    vocabulary = ["red", "green", "blue", "sun", "moon", "tree", "sea"]
    items = {k: " ".join(rng.choices(vocabulary, k=rng.randint(5, 18))) for k in range(6)}
    rows = []
    for i in range(40):
        w = rng.choices(vocabulary, k=rng.randint(0, 20))
        for t in rng.sample(sorted(items), rng.randint(0, 2)):
            p = items[t].split()
            c = rng.randint(0, len(p))
            w = w[:5] + p[c:] + w[5:] + p[:c] if rng.random() < 0.5 else w + p[: max(4, c)]
        rows.append((i, " ".join(w)))

    def covered(d, t):
        free_d, free_t, total = [True] * len(d), [True] * len(t), 0
        while True:
            best = (decontaminate.SEED - 1, 0, 0)
            for j in range(len(t)):
                for i in range(len(d)):
                    n = 0
                    while i + n < len(d) and j + n < len(t) and d[i + n] == t[j + n] and free_d[i + n] and free_t[j + n]:
                        n += 1
                    if n > best[0]:
                        best = (n, i, j)
            n, i, j = best
            if n < decontaminate.SEED:
                return total / len(t)
            free_d[i : i + n] = free_t[j : j + n] = [False] * n
            total += n

    want = {(i, k) for i, text in rows for k, t in items.items() if covered(text.split(), t.split()) >= decontaminate.COVERAGE}
    bench = small(spark, sorted(items.items()), "item_id long, text string")
    assert len(want) > 10
    for limit in (1 << 20, 0):
        assert {(r[0], r[1]) for r in decontaminate.decontaminate(small(spark, rows), bench, max_shared_bytes=limit).select("doc_id", "item_id").collect()} == want


def test_license_scan_by_brute_force(spark, monkeypatch):
    """One edited copy a document against a full (unbanded) local alignment; templates shorter than a run; templates in parts."""
    rng = random.Random(5)
    vocabulary = [f"{a}{b}" for a in "bcdfg" for b in "aeiou"]
    templates = {"two": "brisk walnut", "one": "solitary"} | {f"t{k}": " ".join(rng.choices(vocabulary, k=12 + 9 * k)) for k in range(4)}
    rows = []
    for i in range(60):
        name = rng.choice(sorted(templates))
        w = templates[name].split()
        for _ in range(rng.randint(0, 2) if len(w) > 2 else 0):
            at = rng.randrange(1, len(w) - 1)
            w = rng.choice([w[:at] + w[at + 1 :], w[:at] + ["new"] + w[at:], w[:at] + ["odd"] + w[at + 1 :]])
        rows.append((i, " ".join(["x1"] * rng.randint(0, 9) + w + ["x2"] * rng.randint(0, 9))))

    def best(d, t):
        score, top = {}, (0, 0, 0, 0)
        for i, x in enumerate(t):
            for j, y in enumerate(d):
                s, m, a, e = score.get((i - 1, j - 1), (0, 0, 0, 0))
                if x == y:
                    here = (s + 2, m + 1, a if m else j, j + 1)
                else:
                    here = max([(s - 1, m, a, e)] + [(q[0] - 1, *q[1:]) for q in (score.get((i, j - 1), (0,) * 4), score.get((i - 1, j), (0,) * 4))], key=lambda q: q[0])
                score[i, j] = here if here[0] > 0 else (0, 0, 0, 0)
                top = max(top, score[i, j], key=lambda q: q[0])
        return top[1:]

    want = set()
    for i, text in rows:
        for name, t in templates.items():
            m, a, e = best(text.split(), t.split())
            if m >= license_scan.COVERAGE * len(t.split()):
                want.add((i, name, round(m / len(t.split()), 9), a, e))
    assert len(want) > 50
    for limit in (license_scan.MAX_TEMPLATES, 60):
        monkeypatch.setattr(license_scan, "MAX_TEMPLATES", limit)
        assert {(r[0], r[1], round(r[2], 9), r[3], r[4]) for r in license_scan.license_scan(small(spark, rows), templates).collect()} == want


def test_license_scan_spans_and_edits(spark):
    mit = license_scan.TEMPLATES["mit"]
    edited = mit.replace("free of charge, ", "").replace("software", "program", 1)
    docs = small(spark, [(1, "head words " + mit + " tail"), (2, edited), (3, "Released under the MIT License. And Released under the MIT license!"), (4, "free of charge to any person")])
    got = license_scan.license_scan(docs).collect()
    rows = {(r[0], r[1]): r for r in got}
    assert rows[1, "mit"]["coverage"] == 1.0 and rows[1, "mit"]["first_word"] == 2
    assert 0.8 <= rows[2, "mit"]["coverage"] < 1.0
    assert sum(r[0] == 3 and r[1] == "mit-line" for r in got) == 2 and not any(r[0] == 4 for r in got)


def shingles(t):
    w = (t or "").encode().lower().split()
    n = min(5, len(w))
    return {b" ".join(w[k : k + n]) for k in range(len(w) - n + 1)} if w else set()


def alike(a, b):
    return bool(a) and 5 * len(a & b) >= 4 * len(a | b)


def components(nodes, links):
    comp, changed = {i: i for i in nodes}, True
    while changed:
        changed = False
        for i, j in links:
            low = min(comp[i], comp[j])
            if comp[i] != low or comp[j] != low:
                comp[i] = comp[j] = low
                changed = True
    return comp


def test_pipeline(spark, sf, docs, texts):
    import corpus_pipeline as p

    assert [n for n, _ in p.STAGES] == ["language_id", "exact_dedup", "simhash_dedup", "decontaminate", "byte_bpe"]
    lang = {r[0]: r[1] for r in langid.identify(docs).select("doc_id", "lang_pred").collect()}
    left = {i: t for i, t in texts.items() if lang[i] != "und"}
    best = {}
    for i, t in left.items():
        best[t.translate(LOW)] = max(best.get(t.translate(LOW), i), i)
    left = {i: left[i] for i in best.values()}
    fp = {i: simhash.fingerprint(t.encode()) for i, t in left.items()}
    sets = {i: shingles(t) for i, t in left.items()}
    links = {(i, j) for i in left for j in left if i < j and (((fp[i] ^ fp[j]) & ((1 << 64) - 1)).bit_count() <= 2 or alike(sets[i], sets[j]))}
    comp = components(left, links)
    left = {i: left[i] for i in left if comp[i] == i}
    items = [(r[0], r[1]) for r in spark.read.parquet(f"{sf}/benchmark.parquet").select("item_id", "text").collect()]
    seeds = decontaminate.Seeds(items, decontaminate.SEED)
    clean = {i: t for i, t in left.items() if not any(m[1] >= decontaminate.COVERAGE for m in seeds.match(common.words(decontaminate.normal(t))[0]))}
    got = {r["doc_id"]: r["decoded_sha256"] for r in p.run(spark, sf).collect()}
    assert got == {i: hashlib.sha256(t.encode()).hexdigest() for i, t in clean.items()}


def test_near_stage_drops_edited_copies(spark, docs, texts):
    """Texts of five-word Jaccard >= 0.8 end in one component, however far their fingerprints are apart."""

    rng = random.Random(8)
    rows, vocabulary = [(i, t) for i, t in sorted(texts.items())], ["".join(rng.choices(string.ascii_lowercase, k=6)) for _ in range(3000)]
    for c in range(8):
        w = rng.choices(vocabulary, k=40 + 30 * c)
        for v in range(5):
            x = list(w)
            for _ in range(v * (1 + c // 3)):
                x[rng.randrange(len(x))] = rng.choice(vocabulary)
            rows.append((10_000 + 10 * c + v, " ".join(x)))
    rows += [(20_000, "one two"), (20_001, "One  two"), (20_002, "one three"), (20_003, ""), (20_004, None)]
    sets = {i: shingles(t) for i, t in rows}
    want = {(i, j) for i in sets for j in sets if i < j and alike(sets[i], sets[j])}
    fp = {i: simhash.fingerprint((t or "").encode()) for i, t in rows}
    bits = lambda i, j: ((fp[i] ^ fp[j]) & ((1 << 64) - 1)).bit_count()
    assert any(bits(i, j) > simhash.THRESHOLD for i, j in want)
    comp = components(sets, want | {(i, j) for i in sets for j in sets if i < j and bits(i, j) <= simhash.THRESHOLD})
    got = {r[0] for r in simhash.keep_one(small(spark, rows)).collect()}
    assert got == {i for i in comp if comp[i] == i}


def test_parities_lose_no_similar_pair():
    rng, sets = np.random.default_rng(5), []
    for size in (3, 40, 60, 64, 65, 300, 513, 1030):
        base = rng.integers(0, 1 << 64, size, dtype=np.uint64)
        for share in (0.0, 0.05, 0.1, 0.2):
            fresh = rng.integers(0, 1 << 64, int(size * share), dtype=np.uint64)
            sets.append(np.unique(np.concatenate([base[len(fresh) :], fresh])))
    both = lambda x, y: len(np.intersect1d(x, y))
    expected = set()
    for a, b in combinations(range(len(sets)), 2):
        x, y = simhash.parities(sets[a]), simhash.parities(sets[b])
        small, wide = sorted((x, y), key=len)
        apart = int(np.bitwise_count(small ^ np.bitwise_xor.reduce(wide.reshape(-1, len(small)), axis=0)).sum())
        assert apart <= len(sets[a]) + len(sets[b]) - 2 * both(sets[a], sets[b])
        if 5 * both(sets[a], sets[b]) >= 4 * (len(sets[a]) + len(sets[b]) - both(sets[a], sets[b])):
            expected.add((a, b))
    rows = [{"key": k, "comp": k, "bucket": 0, "members": [{"h": 7, "place": 0}, {"h": -9, "place": 0}], "n": len(s), "odd": simhash.parities(s).tobytes()} for k, s in enumerate(sets)]
    members = pa.list_(pa.struct([("h", pa.int64()), ("place", pa.int64())]))
    schema = pa.schema([("key", pa.int64()), ("comp", pa.int64()), ("bucket", pa.int64()), ("members", members), ("n", pa.int32()), ("odd", pa.binary())])
    out = simhash._rest(pa.Table.from_pylist(rows, schema)).to_pydict()
    left = set(zip(out["a"], out["b"]))
    assert expected <= left and len(left) == len(out["a"]) and len(left) < 80


def test_near_stage_makes_no_pair_of_a_large_group(spark, monkeypatch):
    """Texts that are all nearly similar are named once each, not paired (6,178 rows before), and two blocks of a group still meet."""
    vocabulary = [f"w{i}" for i in range(200)]
    rows = [(i, " ".join(vocabulary[:181] + [f"own{i}x{k}" for k in range(23)])) for i in range(120)]  # Jaccard 177 / 223, under 0.8
    rows += [(1000 + i, " ".join([f"c{k}" if k >= 9 * i else f"late{i}x{k}" for k in range(200)])) for i in range(12)]  # a chain
    sets = {i: shingles(t) for i, t in rows}
    fp = {i: simhash.fingerprint(t.encode()) for i, t in rows}
    near = {(i, j) for i in sets for j in sets if i < j and (alike(sets[i], sets[j]) or ((fp[i] ^ fp[j]) & ((1 << 64) - 1)).bit_count() <= 2)}
    comp, made = components(sets, near), {}

    def counted(df, name="table"):
        out = common.materialise(df, name)
        made[name] = out.count()
        return out

    monkeypatch.setattr(simhash, "materialise", counted)
    for unit in (1 << 18, 2000):
        monkeypatch.setattr(simhash, "UNIT", unit, raising=False)
        got = {r[0] for r in simhash.keep_one(small(spark, rows)).collect()}
        assert got == {i for i in comp if comp[i] == i}
        assert 120 <= made["candidates"] <= 3 * len(rows)
