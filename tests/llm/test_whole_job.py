"""Cases that a shortened operator loses."""

import time
import zlib

import numpy as np
import pyarrow as pa
import pytest
from tokenizers import Tokenizer

from multimine import _tokenizer_assets
from multimine.llm import decontaminate, kernels, lines, lmscore, minhash, packing, secretscan, substring, trie
from multimine.llm.common import pack_table, unpack_ints


def test_a_pair_is_verified_although_an_earlier_band_agrees_in_eight_bits(spark):
    """x and y share band 1 only, of which z is the smallest member, and agree in the last eight bits of band 0."""
    rng = np.random.default_rng(4)
    for _ in range(200):
        w = [f"w{i}" for i in rng.integers(0, 1 << 30, 60)]
        texts = [" ".join(w), *(" ".join([*w[:56], *(f"v{i}" for i in rng.integers(0, 1 << 30, 4))]) for _ in range(100))]
        x, *others = [minhash.circulant_signature(s, 2) for s in minhash.shingle_sets(pa.array(texts))]
        found = [i for i, y in enumerate(others) if x[0] != y[0] and x[0] % 256 == y[0] % 256 and x[1] == y[1]]
        if found:
            break
    z = next(t for t in (" ".join(w[k : k + 5]) for k in range(56)) if minhash.circulant_signature(next(minhash.shingle_sets(pa.array([t]))), 2)[1] == x[1])
    rows = spark.createDataFrame([(0, z), (1, texts[0]), (2, texts[1 + found[0]])], "doc_id long, text string")
    got = {r.doc_id: r.component_id for r in minhash.near_duplicates(rows, bands=2, rows=1).collect()}
    assert got == {0: 0, 1: 1, 2: 1}


def test_the_threshold_keeps_the_recall_when_findings_are_hard_to_tell():
    """Three positives in ten look like the negatives, which are ten times as many."""
    rng = np.random.default_rng(1)
    x = rng.integers(2, 28, (2200, 80))
    y = (np.arange(2200) % 11 == 0).astype(int)
    x[np.flatnonzero(y == 1)[: int(0.7 * y.sum())], 30:50] = 29
    net = secretscan.train(x, y, rounds=60)
    held = np.ones(len(y), bool)
    for label in (0, 1):
        held[np.flatnonzero(y == label)[::2]] = False
    sure = secretscan.probabilities(net, x[held]) >= net.threshold
    assert net.threshold < 0.5 and sure[y[held] == 1].mean() >= secretscan.RECALL
    assert abs(net.precision - y[held][sure].mean()) < 1e-9


def test_ids_are_the_tokenizers_own():
    """Literal special tokens, another file with another splitter, and characters of all kinds."""
    rng = np.random.default_rng(8)
    texts = ["a <|endoftext|> b", "x<|startoftext|>y <|endoftext|><|endoftext|>", "<|ENDOFTEXT|> <| endoftext |> É<|endoftext|>é 日<|startoftext|>", "plain don't 12", "", None, "\x85\xa0\u2003 e\u0301 İ ǅ ß ﬁ ½ ٣"]
    texts += ["".join(map(chr, rng.choice([*range(9, 14), *range(32, 127), 0x85, 0xA0, *range(0xC0, 0x180), 0x301, 0x130, 0x2003, 0x3042, 0x1F600], 60))) for _ in range(400)]
    for name in (packing.TOKENIZER, "byte_bpe_50k.json"):
        path = _tokenizer_assets.path(name)
        coder = Tokenizer.from_file(path)
        assert packing.token_ids(texts, path) == [coder.encode(t or "", add_special_tokens=False).ids for t in texts]
    assert 49407 in packing.token_ids(texts[:1], _tokenizer_assets.path(packing.TOKENIZER))[0]


def shingles(t):
    w = t.lower().split()
    return {tuple(w[i : i + 5]) for i in range(len(w) - 4)}


def test_no_link_is_lost_near_the_threshold(spark):
    """Drifting copies at similarities about 0.75, with strays in their bands: the components of brute force."""
    rng = np.random.default_rng(9)
    texts = []
    for family in range(12):
        base = [f"f{family}w{i}" for i in range(120)]
        for _ in range(14):
            copy = list(base)
            for at in rng.integers(0, 120, rng.integers(0, 6)):
                copy[at] = f"x{rng.integers(0, 1 << 30)}"
            texts.append(" ".join(copy))
            if rng.random() < 0.5:
                base = copy
    texts = [texts[i] for i in rng.permutation(len(texts))]
    sets, head, near = [shingles(t) for t in texts], list(range(len(texts))), 0

    def find(i):
        while head[i] != i:
            i = head[i]
        return i

    for i in range(len(texts)):
        for j in range(i):
            both = len(sets[i] & sets[j])
            if both and 100 * both >= 75 * (len(sets[i]) + len(sets[j]) - both):
                near += 100 * both < 80 * (len(sets[i]) + len(sets[j]) - both)
                a, b = find(i), find(j)
                head[max(a, b)] = min(a, b)
    got = {r.doc_id: r.component_id for r in minhash.near_duplicates(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")).collect()}
    assert near > 30 and got == {i: find(i) for i in range(len(texts))}


def thue_morse(n):
    return "".join("ab"[i.bit_count() & 1] for i in range(n)), "".join("ba"[i.bit_count() & 1] for i in range(n))


@pytest.mark.parametrize("letters", [8, 9, 256, 257, 1024, 2048, 4096])
def test_long_regular_words_differ(letters):
    texts = [x for x in thue_morse(letters)]
    for fold in (False, True):
        data, offs = kernels.text_buffer(pa.array([*texts, texts[0]]))
        starts, ends, _ = kernels.find_words(data, offs)
        a, b, c = kernels.word_hashes(data, starts, ends, fold).tolist()
        assert a != b and a == c
    words = np.array([5, 9], np.uint64)
    for i in (0, 1):
        pattern = words[[int(x == "b") ^ i for x in texts[0]]]
        assert kernels.window_hashes(pattern, letters)[0] != kernels.window_hashes(words[[int(x == "b") ^ (1 - i) for x in texts[0]]], letters)[0]


def test_operators_tell_long_regular_words_apart(spark):
    x, y = thue_morse(1024)
    pair = " ".join(f"w{i}" for i in range(60))
    docs = spark.createDataFrame([(1, f"{x} {pair}"), (2, f"{y} {pair}"), (3, f"{x}\n{y}\n" + "word " * 3)], "doc_id long, text string")
    assert [len(set(map(int, a)) & set(map(int, b))) for a, b in [list(minhash.shingle_sets(pa.array([f"{x} a b c d", f"{y} a b c d"])))]] == [0]
    bench = spark.createDataFrame([(1, y)], "item_id long, text string")
    assert {r.doc_id: r.n_hit for r in decontaminate.contamination(docs, bench).collect()} == {1: 0, 2: 1, 3: 1}
    long = spark.createDataFrame([(i, f"{w} " + " ".join(f"v{j}" for j in range(34))) for i, w in ((1, x), (2, y))], "doc_id long, text string")
    assert {r.n_removed for r in substring.remove_repeats(long).collect()} == {0}
    scored = {r.doc_id: (r.n_known, r.n_tokens) for r in lmscore.score_texts(spark.createDataFrame([(0, x), (2, y)], "doc_id long, text string")).collect()}
    held = {i: zlib.crc32(str(i).encode()) % 7 == 2 for i in (0, 2)}
    assert not any(held.values()) and scored == {0: (2, 2), 2: (2, 2)}
    assert {r.doc_id: r.n_dup_lines for r in lines.judge_lines(docs, None).collect()}[3] == 0


def test_repetitive_texts_and_equal_items(spark):
    """Megabytes of one word against an item of one word, and a thousand equal items: no product of the two."""
    bench = [(i, " ".join(f"q{j}" for j in range(40))) for i in range(1000)] + [(5000, "x " * 20_000)]
    docs = spark.createDataFrame([(1, "x " * 1_500_000), (2, " ".join(f"q{j}" for j in range(5, 35)) + " end")], "doc_id long, text string")
    began = time.perf_counter()
    got = {r.doc_id: r for r in decontaminate.contamination(docs, spark.createDataFrame(bench, "item_id long, text string")).collect()}
    assert time.perf_counter() - began < 60
    assert (got[1].n_hit, got[1].n_items, got[1].longest_words, got[1].longest_start, got[1].longest_item) == (1_500_000, 1, 20_000, 0, "5000")
    assert (got[2].n_hit, got[2].n_items, got[2].longest_words) == (30, 1000, 30)


def test_each_different_ngram_is_looked_up_once(monkeypatch):
    docs = [(i, " ".join(f"w{(i % 3 + j * j) % 11}" for j in range(60))) for i in range(24)]
    packed = [pack_table(pa.table({"doc_id": pa.array([d for d, _ in docs[k::4]], pa.int64()), "text": [t for _, t in docs[k::4]]})) for k in range(4)]
    held = [pa.table({"batch": pa.array([k], pa.int64()), "packed": pa.array([p], pa.binary())}) for k, p in enumerate(packed)]
    words = pa.Table.from_batches([r for h in held for r in lmscore._ask_words(1, 7, 2)(iter(h.to_batches()))])
    told = lmscore._number_words(1)(words).to_pylist()
    tokens = told[-1]["n"]
    replies = [pa.Table.from_pylist([{k: r[k] for k in ("batch", "shard", "kind", "x", "y", "z")} for r in told if r["batch"] == k]) for k in range(4)]
    asked = pa.concat_tables([lmscore._ask_grams(1, 7, 2, tokens)(h, r) for h, r in zip(held, replies, strict=True)])
    seen, child = [], trie.NgramTrie.child
    monkeypatch.setattr(trie.NgramTrie, "child", lambda self, level, parents, symbols: seen.append((level, len(symbols))) or child(self, level, parents, symbols))
    answer = lmscore._answer_grams(asked)
    texts = [["<s>", *t.split(), "</s>"] for _, t in docs]
    assert sum(n for level, n in seen if level == 1) == len({p for t in texts for p in zip(t, t[1:], strict=False)})
    assert sum(n for level, n in seen if level == 2) == len({p for t in texts for p in zip(t, t[1:], t[2:], strict=False)})
    for row, b in zip(answer.to_pylist(), asked.to_pylist(), strict=True):
        assert [len(unpack_ints(row[c], np.uint16)) for c in "xyz"] == [len(unpack_ints(b[c], np.uint32)) for c in ("b_counts", "b_counts", "c_counts")]


def test_rows_are_ordered_by_one_integer_where_it_holds_all_keys():
    rng = np.random.default_rng(4)
    for bounds in ((3, 50, 50), (1 << 30, 1 << 30, 1 << 30)):
        keys = np.unique(np.stack([rng.integers(0, n, 500) for n in bounds], axis=1), axis=0)
        keys = keys[rng.permutation(len(keys))]
        assert (keys[lmscore.order_of(*zip(keys.T, bounds, strict=True))] == keys[np.lexsort(keys.T[::-1])]).all()


def test_elias_fano_holds_more_entries_than_it_packs_at_once():
    values = np.cumsum(np.random.default_rng(5).integers(1, 90, (1 << 20) + 777)).astype(np.uint64)
    level = trie.EliasFano.build(values)
    some = np.concatenate([np.arange(5), np.arange((1 << 20) - 3, (1 << 20) + 3), [len(values) - 1]])
    assert (level.access(some) == values[some]).all()
    assert (level.access(np.arange(len(values))) == values).all()
    assert (level.find(values) == np.arange(len(values))).all() and level.find(values[:1] - np.uint64(1)).tolist() == [-1]


@pytest.mark.parametrize("n_good, n_bad", [(7, 3), (2, 5), (4, 4), (3, 0)])
def test_every_run_of_lines_takes_part_in_a_mixed_one(n_good, n_bad):
    good, bad = [np.full(2, 10 + i, np.uint16) for i in range(n_good)], [np.full(3, 90 + i, np.uint16) for i in range(n_bad)]
    runs = lines.training_runs(good, bad, list(range(1, n_good + 1)), list(range(1, n_bad + 1)))
    mixed = np.repeat(runs.kinds == 2, runs.sizes)
    assert set(runs.marks[mixed].tolist()) == ({int(x[0]) for x in good + bad} if n_bad else set())
    assert (runs.states[mixed] == (runs.marks[mixed] < 90)).all()
