"""The text operators on Spark: odd rows, empty tables, clashing columns, and brute force."""

import hashlib
import random
import re

import pytest
from pyspark.sql import functions as F

from hopwise.llm.op1_token_counts import token_counts
from hopwise.llm.op2_warc_index import capture_runs, merge_runs, warc_round_trip, write_archives
from hopwise.llm.op3_chat_examples import digests, examples, format_conversations, parse, render
from hopwise.llm.op4_quality_rules import quality_filter
from hopwise.llm.op5_language_id import fit, held_out, identify
from hopwise.llm.op6_decontaminate import benchmark_hits
from hopwise.llm.op7_sentence_spans import remove_repeated_spans
from hopwise.llm.op8_mixing import KEYS, cells_of, flattened, mix_sources, rake, with_cells
from hopwise.llm.op9_minhash import near_duplicates
from hopwise.llm.op10_suffix_array import remove_repeats

DOCS = "doc_id long, text string, lang string, source string, n_chars long"
#: Columns that operators make themselves, in the input too.
CLASH = ["packed", "cls", "kept", "n", "bucket", "span", "gram", "mix_kept", "tokens", "weight", "left", "cut", "a", "b"]


def words(n, seed, vocabulary=400):
    rnd = random.Random(seed)
    return " ".join(f"w{rnd.randrange(vocabulary)}" for _ in range(n))


ROWS = [
    (1, None, None, None, None), (2, "", "en", "s", 0), (3, " \n\t", "en", None, 3), (4, "one", "en", "s", 3), (5, "A b", None, "s", 3),
    (6, words(200, 1), "en", "s", 1), (7, words(200, 1), "en", "s", 1), (7, words(200, 1), "en", "s", 1), (8, words(200, 1) + " tail", "de", "t", 1),
    (9, words(30_000, 2), "de", "t", 1), (10, "é" * 5_000, "fr", "t", 1), (11, "12 34. 56!", "fr", "t", 1), (12, words(90, 3) + ". " + words(60, 4) + ".", "fr", "t", 1),
    (13, words(60, 4) + ". " + words(80, 5) + ".", "fr", "u", 1), (14, "x" * 20_000, "en", "u", 1), (None, "null id " + words(80, 6), "en", "u", 1),
]


@pytest.fixture(scope="module")
def docs(spark):
    d = spark.createDataFrame(ROWS, DOCS).repartition(3)
    return d.withColumns({c: F.lit("x") for c in CLASH})


@pytest.fixture(scope="module")
def bench(spark):
    return spark.createDataFrame([(1, words(60, 4)), (2, None), (3, ""), (4, "w1 w2"), (4, "w1 w2")], "item_id long, text string")


def run_all(docs, bench):
    fitted = fit(docs.where(~held_out(F.col("doc_id"))))
    return {
        1: token_counts(docs), 4: quality_filter(docs), 5: identify(docs, fitted), 6: benchmark_hits(docs, bench), 7: remove_repeated_spans(docs),
        8: mix_sources(docs), 9: near_duplicates(docs), 10: remove_repeats(docs),
    }


@pytest.fixture(scope="module")
def results(docs, bench):
    return {n: df.collect() for n, df in run_all(docs, bench).items()}


def test_each_row_gets_one_result(results):
    for n, rows in results.items():
        assert sorted((r.doc_id or -1) for r in rows) == sorted((r[0] or -1) for r in ROWS), n


def test_odd_rows(results):
    of = lambda n, i: next(r for r in results[n] if r.doc_id == i)
    assert (of(1, 1).n_bytes, of(1, 1).n_tokens, of(1, 2).n_tokens) == (0, 0, 0)
    assert of(4, 1).base_failed and not of(4, 1).kept and of(4, 9).n_words == 30_000
    assert [of(5, i).lang_pred for i in (1, 2, 3, 11)] == ["und"] * 4 and all(of(5, i).rejected for i in (1, 2, 3, 11))
    assert of(6, 1).n_words == 0 and of(6, 12).items == ["1"] and of(6, 13).items == ["1"] and len(of(6, 12).hit_words) == 60
    assert of(7, 13).n_removed >= 1 and of(7, 12).n_removed == 0 and of(7, 6).n_removed == 0 and of(7, 7).n_removed == of(7, 7).n_sentences
    assert of(9, 7).component_id == 6 and not of(9, 7).kept and of(9, 8).component_id == 6 and of(9, 1).n_shingles == 0 and of(9, 1).kept
    assert of(10, 7).n_removed == of(10, 7).n_bytes and of(10, 6).n_removed == 0 and of(10, 1).kept_sha256 == hashlib.sha256(b"").hexdigest()
    assert of(8, 1).mix_source == "" and of(8, 1).mix_tokens == 0


def test_empty_tables(spark, docs, bench):
    for n, df in run_all(docs.limit(0), bench).items():
        assert df.count() == 0, n
    assert benchmark_hits(docs, bench.limit(0)).where(F.size("items") > 0).count() == 0


def test_benchmark_in_several_passes(docs, bench):
    one = {(r.doc_id, r.n_words, tuple(sorted(r.hit_words)), tuple(r.items)) for r in benchmark_hits(docs, bench).collect()}
    many = {(r.doc_id, r.n_words, tuple(sorted(r.hit_words)), tuple(r.items)) for r in benchmark_hits(docs, bench, block_bytes=100).collect()}
    assert one == many


# -- archives ---------------------------------------------------------------------

ODD_PAGES = [(10**12, "http://a.example.org/far", "z" * 1200), (-5, "x", "ends with\r\n"), (11, "x", "ends with\r\n\r\n"), (12, "x", "\r\n\r\n\r\nstarts " + "y" * 3000), (None, None, "no id")]
PAGES = [(i, f"http://{'abc'[i % 3]}.example.org/p{i % 4}", h) for i, h in enumerate(["x" * 999, "y" * 1000, None, "", "y" * 1000, "é\r\n\r\nWARC/1.1\r\n" * 200, "y" * 1000])] + [(9, None, "z")]


@pytest.fixture(scope="module")
def pages(spark):
    return spark.createDataFrame(PAGES, "page_id long, url string, html string").withColumn("value", F.lit(1)).repartition(3)


def test_warc_round_trip(pages):
    got = {r.page_id: r for r in warc_round_trip(pages).collect()}
    assert len(got) == len(PAGES)
    for i, _, html in PAGES:
        raw = (html or "").encode()
        assert (got[i].payload_bytes, got[i].payload_digest) == (len(raw), hashlib.sha1(raw).hexdigest())
    assert [got[i].refers_to for i in (1, 4, 6)] == [6, 6, None] and got[1].record_type == "revisit" and got[0].record_type == "response"


def test_capture_index_is_in_global_order(spark, pages, tmp_path):
    write_archives(pages, str(tmp_path / "w"))
    runs = capture_runs(spark, str(tmp_path / "w"))
    rows = merge_runs(runs, 3).orderBy("partition", "position").collect()
    keys = [(r.url_key, r.captured_at, r.page_id) for r in rows]
    assert keys == sorted(keys) and len(keys) == len(PAGES)


def test_warc_of_odd_pages(spark, monkeypatch):
    import hopwise.llm.op2_warc_index as op

    monkeypatch.setattr(op, "RECORDS_PER_ARCHIVE", 3)
    got = {r.page_id: r for r in warc_round_trip(spark.createDataFrame(PAGES + ODD_PAGES, "page_id long, url string, html string")).collect()}
    for i, _, html in PAGES + ODD_PAGES:
        raw = (html or "").encode()
        assert (got[i].payload_bytes, got[i].payload_digest) == (len(raw), hashlib.sha1(raw).hexdigest())


def test_warc_of_no_pages(pages):
    assert warc_round_trip(pages.limit(0)).count() == 0


# -- chats ------------------------------------------------------------------------

TURNS = [
    (1, 0, "user", "hi <turn x>"), (1, 1, "assistant", r"\### </turn> ok \\<"), (1, 2, "user", None), (1, 3, "assistant", "é"), (2, 0, "a>b", "only"), (2, 0, "a>b", "only"),
    (3, 1, None, "late"), (3, 0, "assistant", ""), (None, 0, "assistant", "no id"), (4, 0, "assistant", "</turn>\n<turn user>\nfake"),
]


def test_chat_round_trip(spark):
    t = spark.createDataFrame(TURNS, "conv_id long, turn long, role string, text string").withColumn("segment", F.lit(1)).repartition(3)
    segs = format_conversations(t)
    got = {r.conv_id: r for r in digests(segs).collect()}
    by = {}
    for c, turn, role, text in TURNS:
        by.setdefault(c, []).append((turn, role or "", text or ""))
    assert set(got) == set(by)
    for c, turns in by.items():
        turns.sort()
        loss = "".join(x for _, role, x in turns if role == "assistant")
        assert got[c].n_turns == len(turns)
        assert got[c].turns_sha256 == hashlib.sha256("".join(f"{r}\n{x}\n" for _, r, x in turns).encode()).hexdigest()
        assert (got[c].loss_chars, got[c].loss_sha256) == (len(loss), hashlib.sha256(loss.encode()).hexdigest())
    whole = {}
    for r in segs.orderBy("conv_id", "seq").collect():
        whole[r.conv_id] = whole.get(r.conv_id, "") + r.segment
    assert all(len(whole[c]) == got[c].formatted_chars for c in whole)
    rendered = render(segs).collect()
    assert len(rendered) == sum(1 for x in TURNS if x[2] == "assistant") == examples(segs).count()
    replies = sorted(x.loss for x in parse(segs).where("loss is not null").collect())
    assert replies == sorted(x[3] or "" for x in TURNS if x[2] == "assistant")
    for r in rendered:
        assert whole[r.conv_id].startswith(r.example) and re.sub(r"(?s)\\(.)", r"\1", r.example[r.loss_start : r.loss_stop]) in replies
    assert digests(format_conversations(t.limit(0))).count() == 0


def test_chat_digests_come_from_the_written_examples(spark):
    from hopwise.llm.op3_chat_examples import format_examples

    t = spark.createDataFrame(TURNS, "conv_id long, turn long, role string, text string")
    segs, written = format_examples(t)
    assert sorted(map(str, written.collect())) == sorted(map(str, examples(segs).collect())) and written.count() == 5
    assert sorted(map(str, digests(segs, written).collect())) == sorted(map(str, digests(segs).collect()))
    # Without an example its reply is not trained on.
    less = {r.conv_id: r.loss_chars for r in digests(segs, written.where("conv_id <> 1 or target_seq <> 2")).collect()}
    assert less[1] == 1 and less[4] == len(TURNS[-1][3])


# -- statistics -------------------------------------------------------------------


def test_quality_fences_drop_outliers_only(spark):
    rows = [(i, words(120, i), "en", "s", 1) for i in range(300)] + [(1000, " ".join("#" * 30 for _ in range(100)) + " " + words(60, 1), "en", "s", 1)]
    got = {r.doc_id: r.kept for r in quality_filter(spark.createDataFrame(rows, DOCS)).collect()}
    assert not got[1000] and all(got[i] for i in range(300))


def test_language_accuracy_on_held_out_rows(spark):
    import os

    at = "/root/testdata/sf0.001/documents.parquet"
    if not os.path.exists(at):
        pytest.skip("no test tables here")
    d = spark.read.parquet(at)
    found = identify(d, fit(d.where(~held_out(F.col("doc_id"))))).join(d.select("doc_id", "lang"), "doc_id").where(held_out(F.col("doc_id")))
    right, n, rejected = found.agg(F.count_if(F.col("lang") == F.col("lang_pred")), F.count("*"), F.count_if("rejected")).first()
    assert right >= 0.97 * n and rejected <= 0.05 * n


def test_raking_meets_its_targets(spark):
    rnd = random.Random(3)
    rows = [(i, words(rnd.randint(5, 900), i), rnd.choice("xyz"), rnd.choice("pq"), 1) for i in range(300)]
    cells = cells_of(with_cells(spark.createDataFrame(rows, DOCS)))
    targets = {k: flattened(cells, k, 0.5) for k in KEYS}
    raked = rake(cells, targets, 30)
    for k in KEYS:
        want = {r[k]: r["target"] for r in targets[k].collect()}
        got = {r[k]: r["w"] for r in raked.groupBy(k).agg(F.sum("weight").alias("w")).collect()}
        assert all(abs(got[x] - want[x]) < 1e-4 for x in want)
    mixed = mix_sources(spark.createDataFrame(rows, DOCS)).agg(F.max("mix_probability"), F.min("mix_probability")).first()
    assert mixed[0] == 1.0 and mixed[1] > 0


# -- rows told apart ------


def test_rows_that_share_an_id_are_judged_by_their_own_text(spark):
    p, q, t = words(70, 801, 5000), words(70, 802, 5000), words(70, 803, 5000)
    rows = [(1, p), (5, p), (5, q), (None, t), (None, t), (4, t), (None, words(70, 804, 5000)), (5, q)]
    d = spark.createDataFrame(rows, "doc_id long, text string")
    want = sorted([(1, p), (4, t), (5, ""), (5, q), (5, q), (-1, ""), (-1, ""), (-1, rows[6][1])])
    for op in (remove_repeats, lambda x: remove_repeated_spans(x, to_ends=True)):
        got = sorted((-1 if r.doc_id is None else r.doc_id, r.kept.strip()) for r in op(d).collect())
        assert got == want, op
    near = [(r.doc_id, r.component_id, r.stays) for r in near_duplicates(d).collect()]
    assert sorted(x for x in near if x[0] == 5) == [(5, 1, False), (5, 5, True), (5, 5, True)]
    assert sorted((str(x[1]), x[2]) for x in near if x[0] is None) == [("4", False), ("4", False), ("None", True)]


def test_hot_keys_are_joined_apart(spark, monkeypatch):
    import hopwise.llm.common as common

    rnd = random.Random(8)
    rows = [(i, f"{words(rnd.randint(1, 30), i, 5000)}. {words(40, 900)}. {words(40, 901 + i % 7, 5000)}.") for i in range(80)]
    d = spark.createDataFrame(rows, "doc_id long, text string")
    plain = [{r.doc_id: r.kept for r in op(d).collect()} for op in (remove_repeats, remove_repeated_spans)]
    monkeypatch.setattr(common, "HOT_ROWS", 15)
    assert plain == [{r.doc_id: r.kept for r in op(d).collect()} for op in (remove_repeats, remove_repeated_spans)]
    assert all(words(40, 900) not in plain[0][i] for i in range(1, 80))


# -- duplicates -------------------------------------------------------------------


def test_sentence_spans_against_brute_force(spark):
    rnd = random.Random(4)
    pool = [f"{words(rnd.randint(2, 12), 100 + i)}." for i in range(60)]
    rows = [(i, rnd.choice([" ", "\n"]).join(rnd.choice(pool) for _ in range(rnd.randint(0, 40)))) for i in range(60)]
    got = {r.doc_id: r for r in remove_repeated_spans(spark.createDataFrame(rows, "doc_id long, text string"), 16, 2).collect()}
    seen, cover = {}, {}
    for i, text in rows:
        s = [x.split() for x in re.split(r"(?<=\.)\s+|\n+", text) if x.strip()]
        cover[i] = [False] * len(s)
        for a in range(len(s)):
            b = a + 2
            while b <= len(s) and sum(map(len, s[a:b])) < 16:
                b += 1
            if b > len(s):
                continue
            key = " ".join(w for x in s[a:b] for w in x)
            if key in seen:
                cover[i][a:b] = [True] * (b - a)
            seen.setdefault(key, (i, a))
        assert got[i].n_sentences == len(s)
        assert got[i].n_removed == sum(cover[i])
        assert got[i].kept.split() == [w for x, gone in zip(s, cover[i]) if not gone for w in x]


def test_repeats_go_to_their_last_sentence(spark):
    passage = "".join(f"{words(10, 50 + i)}. " for i in range(4)) + "short end. "
    bare = words(60, 90, 5000)
    rows = [(1, f"{words(5, 1)}. {passage}{words(5, 2)}."), (2, f"{words(7, 3)}. {passage}{words(5, 4)}."), (3, "a few words"), (4, "A few  words")]
    rows += [(10 + i, f"{words(30 + i, 200 + i, 5000)} {bare} {words(30, 300 + i, 5000)}") for i in range(13)]
    got = {r.doc_id: r.kept for r in remove_repeated_spans(spark.createDataFrame(rows, "doc_id long, text string"), to_ends=True).collect()}
    assert got[1] == rows[0][1] and got[2] == f"{words(7, 3)}. {words(5, 4)}."
    assert got[3] == "a few words" and got[4] == ""
    # Inside text without stops, wherever the passage stands in it.
    assert got[10] == rows[4][1]
    assert all(len(got[10 + i].split()) <= 60 + i + 36 and " ".join(bare.split()[18:42]) not in got[10 + i] for i in range(1, 13))


@pytest.mark.parametrize("block, block_members", [(8, 10**6), (10**6, 300)])
def test_near_duplicates_against_brute_force(spark, monkeypatch, block, block_members):
    import hopwise.llm.op9_minhash as op

    monkeypatch.setattr(op, "BLOCK", block)
    monkeypatch.setattr(op, "BLOCK_MEMBERS", block_members)
    rnd = random.Random(5)
    bases = [[f"w{rnd.randrange(900)}" for _ in range(rnd.choice([1, 2, 6, 40, 120]))] for _ in range(25)]
    rows = []
    for i in range(220):
        b = list(rnd.choice(bases))
        for _ in range(rnd.randint(0, max(1, len(b) // 12))):
            b[rnd.randrange(len(b))] = f"w{rnd.randrange(900)}"
        rows.append((i * 7 % 1009, " ".join(b)))
    sets = {d: ({tuple(w[i : i + 2]) for i in range(len(w) - 1)} or {tuple(w)}) for d, t in rows for w in [t.split()]}
    up = {d: d for d in sets}

    def top(x):
        while up[x] != x:
            x = up[x]
        return x

    ids = sorted(sets)
    for i, a in enumerate(ids):
        for b in ids[i + 1 :]:
            n = len(sets[a] & sets[b])
            if 100 * n >= 80 * (len(sets[a]) + len(sets[b]) - n):
                p, q = sorted((top(a), top(b)))
                up[q] = p
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in near_duplicates(spark.createDataFrame(rows, "doc_id long, text string"), 2).collect()}
    assert got == {d: (len(sets[d]), top(d)) for d in sets}


@pytest.mark.parametrize("bucket_strings", [10**6, 400])
def test_substrings_against_brute_force(spark, monkeypatch, bucket_strings):
    import hopwise.llm.op10_suffix_array as op

    monkeypatch.setattr(op, "BUCKET_STRINGS", bucket_strings)
    rnd = random.Random(6)
    passages = [words(60, 50 + i, 30) for i in range(4)]
    rows = []
    for i in range(90):
        parts = [rnd.choice([lambda: rnd.choice(passages)[rnd.randint(0, 40) :], lambda: "ab" * rnd.randint(20, 90), lambda: words(rnd.randint(3, 40), rnd.random(), 90) + "é"])() for _ in range(rnd.randint(0, 4))]
        rows.append((i * 3 % 91, "".join(parts)))
    got = {r.doc_id: (r.n_bytes, r.n_removed, r.n_spans, r.kept_sha256) for r in remove_repeats(spark.createDataFrame(rows, "doc_id long, text string").repartition(3)).collect()}
    seen, want = set(), {}
    for d, text in sorted(rows):
        raw, gone = text.encode(), [False] * len(text.encode())
        for p in range(len(raw) - 99):
            if raw[p : p + 100] in seen:
                gone[p : p + 100] = [True] * 100
            seen.add(raw[p : p + 100])
        want[d] = (len(raw), sum(gone), sum(g and (i == 0 or not gone[i - 1]) for i, g in enumerate(gone)), hashlib.sha256(bytes(x for x, g in zip(raw, gone) if not g)).hexdigest())
    assert got == want
