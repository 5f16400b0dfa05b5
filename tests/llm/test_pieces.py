"""The text operators' inner parts, without Spark."""

import gzip
import io
import random
import re

import numpy as np
import pyarrow as pa
import pytest

from hopwise.llm.common import slices, text_buffers
from hopwise.llm.op1_token_counts import Counter, vocabulary_path
from hopwise.llm.op2_warc_index import LoserTree, read_records, url_key
from hopwise.llm.op4_quality_rules import text_counts
from hopwise.llm.op5_language_id import ALPHABET, ORDER, kneser_ney, word_scores
from hopwise.llm.op6_decontaminate import Benchmark, Words
from hopwise.llm.op7_sentence_spans import sentences
from hopwise.llm.op9_minhash import class_names, low_bits, minima, shared_sizes, shingle_sets
from hopwise.llm.op10_suffix_array import anchors, multikey_order, solve_bucket

ODD = [None, "", " ", "\n\n", "a", "The the THE the", "é ü ñ 中文 中文", "x" * 3000, "one two three " * 300, "a\tb\rc\x0bd\x0ce", "#*$%&|<>", "'s 'll  two  blanks ", "\x1c\x85  end"]


def buffers(texts):
    return text_buffers(pa.array(texts, pa.string()))


def lowered_words(text, pattern):
    raw = bytes(c + 32 if 65 <= c <= 90 else c for c in (text or "").encode())
    return re.findall(pattern, raw)


@pytest.fixture(scope="module")
def counter():
    return Counter(vocabulary_path())


def test_token_counts_equal_the_library(counter):
    from tokenizers import Tokenizer

    lib, rnd = Tokenizer.from_file(vocabulary_path()), random.Random(1)
    bits = ["a", "B", "é", " ", "  ", "\n", "\t", "'s", "'ll", "1", "٣", "!", "…", "<|endoftext|>", " ", "中", "the", "\x1c", "\x85", "<|endof", "²", "\r\n"]
    texts = [t or "" for t in ODD] + ["".join(rnd.choice(bits) for _ in range(rnd.randint(0, 14))) for _ in range(3000)]
    assert [counter.count(t) for t in texts] == [len(lib.encode(t, add_special_tokens=False).ids) for t in texts]


def test_token_tables_are_bounded():
    small = Counter(vocabulary_path(), entries=10)
    assert small.count(" ".join(f"w{i}" for i in range(500))) == Counter(vocabulary_path()).count(" ".join(f"w{i}" for i in range(500)))
    assert len(small.chunk_counts) <= 10 and len(small.piece_counts) <= 10


def test_loser_tree_merges_like_sorting():
    rnd = random.Random(2)
    for _ in range(200):
        runs = [sorted(rnd.randint(0, 30) for _ in range(rnd.randint(0, 9))) for _ in range(rnd.randint(0, 9))]
        assert list(LoserTree([iter(r) for r in runs], lambda x: x)) == sorted(x for r in runs for x in r)


def test_records_with_line_ends_inside_their_blocks():
    block = b"x\r\n\r\nWARC/1.1\r\n\r\n"
    raw = b"".join(b"WARC/1.1\r\nWARC-Type: response\r\nContent-Length: %d\r\n\r\n%s\r\n\r\n" % (len(b), b) for b in (block, b"", block))
    got = list(read_records(gzip.GzipFile(fileobj=io.BytesIO(gzip.compress(raw)))))
    assert [b for _, _, b in got] == [block, b"", block]
    assert all(raw[at : at + 4] == b"WARC" for at, _, _ in got)


def test_url_keys_put_a_site_together():
    assert url_key("http://www.b.example.org:80/P?Q=1") == "org,example,b)/p?q=1"
    assert url_key("http://[bad") == "http://[bad" and url_key("") == ")/"


def test_text_counts_against_brute_force():
    rnd = random.Random(3)
    texts = ODD + ["".join(rnd.choice(["a ", "b ", "a b c ", "#x\n", "a\n", "\n", "é "]) for _ in range(rnd.randint(0, 60))) for _ in range(300)]
    got = np.stack(text_counts(*buffers(texts)), 1).tolist()
    for text, row in zip(texts, got):
        text = text or ""
        w = re.findall(r"[^\x20\x09-\x0D]+", text)
        tri = [tuple(w[i : i + 3]) for i in range(len(w) - 2)]
        hit = {i + j for i, t in enumerate(tri) if tri.count(t) > 1 for j in range(3)} if len(tri) < 400 else set(range(len(w)))
        lines = [x for x in text.split("\n") if re.search(r"[^\x20\x09-\x0D]", x)]
        assert row == [len(w), sum(map(len, w)), sum(text.count(c) for c in "#*$%&|<>"), len(lines) - len(set(lines)), len(hit)]


def dictionary_model(counted):
    """Probability of a character after a context, by Kneser and Ney over plain dictionaries."""
    tables = []  # by order - 1: counts of n-grams, each as (context, character)
    for k in range(1, ORDER + 1):
        raw, before = {}, {}
        for w, n in counted:
            s = f" {w} "
            for i in range(1, len(s)):
                if i < k - 1:
                    continue
                gram = s[i - k + 1 : i + 1]
                if k == ORDER or i == k - 1:
                    raw[gram] = raw.get(gram, 0) + n
                else:
                    before.setdefault(gram, set()).add(s[i - k])
        tables.append({g: raw.get(g, 0) + len(before.get(g, ())) for g in raw.keys() | before.keys()})

    def p(context, c):
        k = len(context) + 1
        table = tables[k - 1]
        ones, twos = (sum(1 for x in table.values() if x == j) for j in (1, 2))
        d = min(max(ones / (ones + 2 * twos), 0.1), 0.95) if ones else 0.5
        lower = p(context[1:], c) if k > 1 else 1 / ALPHABET
        after = [x for g, x in table.items() if g[:-1] == context]
        if not after:
            return lower
        return max(table.get(context + c, 0) - d, 0) / sum(after) + d * len(after) / sum(after) * lower

    return p


def test_language_models_against_dictionaries():
    counted = [("ab", 3.0), ("abc", 1.0), ("b", 2.0), ("abcabcab", 4.0), ("cabbage", 1.0)]
    model, p = kneser_ney([w for w, _ in counted], np.array([n for _, n in counted])), dictionary_model(counted)
    probes = ["ab", "zz", "abcab", "cabbages", "b", "gab"]
    scores, sizes = word_scores([model], probes)
    assert sizes.tolist() == [len(w) + 1 for w in probes]
    want = [sum(np.log(p(f" {w} "[max(0, i - ORDER + 1) : i], f" {w} "[i])) for i in range(1, len(w) + 2)) for w in probes]
    assert np.allclose(scores[:, 0], want, rtol=1e-4)
    # After any context the letters seen and the unseen rest of the alphabet sum to one.
    seen = sorted(set("".join(w for w, _ in counted)) | {" "})
    for context in ("", " ", " a", " ab", "cab", "abca", " zz"):
        assert abs(sum(p(context, c) for c in seen) + (ALPHABET - len(seen)) * p(context, "?") - 1) < 1e-9


def test_wu_manber_against_brute_force():
    rnd = random.Random(4)
    vocabulary = ["a", "b", "c", "d", "É", "9x"]
    items = [None, "", "a b", "c"] + [" ".join(rnd.choice(vocabulary) for _ in range(rnd.randint(3, 16))) for _ in range(12)]
    texts = ODD + [rnd.choice([" ", ", ", "-"]).join(rnd.choice(vocabulary) for _ in range(rnd.randint(0, 700))) for _ in range(60)]
    pattern = rb"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+"
    bench = Benchmark([str(i) for i in range(len(items))], items)
    words_of = Words(*buffers(texts))
    count = words_of.count
    inside, found = bench.hits(words_of)
    at = 0
    for text, n, ids in zip(texts, count, found):
        words = lowered_words(text, pattern)
        assert n == len(words)
        want, hit = set(), set()
        for i, item in enumerate(items):
            iw = lowered_words(item, pattern)
            m = min(10, len(iw))
            windows = {tuple(iw[j : j + m]) for j in range(len(iw) - m + 1)} if m else set()
            for j in range(len(words) - m + 1):
                if m and tuple(words[j : j + m]) in windows:
                    want.add(str(i))
                    hit.update(range(j, j + m))
        assert ids == sorted(want)
        assert np.flatnonzero(inside[at : at + n]).tolist() == sorted(hit)
        at += n


def test_sentences_cover_their_text():
    texts = ["One. Two!  Three?\nFour\n\n Five... six.", "", None, "  lead. x"]
    first, count = sentences(*buffers(texts))
    assert count.tolist() == [6, 0, 0, 2]


def test_shingle_sets_and_classes():
    texts = ODD + ["b a\n b", "B  A b", "q"]
    values, count = shingle_sets(*buffers(texts), 2)
    for text, n in zip(texts, count):
        w = lowered_words(text, rb"[^\x20\x09-\x0D]+")
        assert n == (len({tuple(w[i : i + 2]) for i in range(len(w) - 1)}) if len(w) > 1 else len(w))
    names = class_names(values, count)
    assert names[-3] == names[-2] and len(set(names[:-3])) == len({tuple(v) for v in np.split(values, np.cumsum(count)[:-1])[:-3]})


def test_packed_signatures_estimate_similarity():
    rnd = np.random.default_rng(5)
    base = rnd.integers(0, 1 << 63, 1000).astype(np.uint64)
    for share in (0.5, 0.8, 0.95):
        other = np.concatenate((base[: int(1000 * share)], rnd.integers(0, 1 << 63, 1000 - int(1000 * share)).astype(np.uint64)))
        truth = int(1000 * share) / (2000 - int(1000 * share))
        bits = low_bits(minima(np.concatenate((np.sort(base), np.sort(other))), np.array([1000, 1000])))
        lanes = [(int(a) >> s & 15) == (int(b) >> s & 15) for a, b in zip(bits[0], bits[1]) for s in range(0, 64, 4)]
        assert abs((np.mean(lanes) - 1 / 16) / (15 / 16) - truth) < 0.2


def test_shared_sizes():
    sets = [np.array(x, np.uint64) for x in ([1, 2, 3], [2, 3, 4], [9], [])]
    assert shared_sizes(sets, np.array([0, 2]), np.array([1, 3])).tolist() == [[2, 0], [0, 0]]


def test_every_window_has_its_anchor():
    texts = ["ab" * 200, "x" * 99, "y" * 100, "".join(random.Random(6).choice("abc ") for _ in range(2000))]
    data, off = buffers(texts)
    doc, at, first, last, _ = anchors(data, off, 100)
    starts = sorted(s for a, b in zip(first, last) for s in range(a, b + 1))
    assert starts == [s for i in range(len(texts)) for s in range(off[i], off[i + 1] - 99)]
    assert all(a <= p <= b + 68 and p >= a for p, a, b in zip(at, last, first) if p >= b) and len(set(zip(doc, at))) == len(at)


def test_multikey_order_sorts_and_groups():
    rnd = random.Random(7)
    rows = [tuple(rnd.randint(0, 2) for _ in range(4)) for _ in range(500)]
    k = np.array(rows, np.uint64)
    order, cls = multikey_order(len(rows), lambda j, r: k[r, j], 4)
    assert [rows[i] for i in order] == sorted(rows)
    assert cls.max() + 1 == len(set(rows)) and all((cls[i] == cls[i + 1]) == (rows[order[i]] == rows[order[i + 1]]) for i in range(499))


def test_a_bucket_keeps_the_earliest_occurrence():
    gram = b"g" * 32 + b"h" * 68
    doc, start, stop, strings = solve_bucket(np.frombuffer(gram * 3, np.uint8), np.arange(4) * 100, np.zeros(3, np.int64), np.array([5, 3, 3]), np.array([0, 7, 2]), 100)
    assert sorted(zip(doc.tolist(), start.tolist(), stop.tolist())) == [(3, 7, 107), (5, 0, 100)]
    assert strings == [(3, 2, gram)]


def test_slices_keep_rows_in_order():
    batch = pa.RecordBatch.from_pydict({"text": pa.array(["a" * n for n in (5, 50, 1, 0, 7)] + [None])})
    parts = list(slices(iter([batch]), most=10))
    assert [t for p in parts for t in p.column(0).to_pylist()] == batch.column(0).to_pylist()
