"""Operators over the whole corpus: repeated strings, near duplicates, leaks, packing, pipeline."""

import hashlib
import random
import zlib
from collections import Counter

import duckdb
import numpy as np
from pairdist import _tokenizer_assets
import pyarrow as pa
import pytest

from pairdist.llm import components, decontaminate, near_dup, packing, queries, suffix_dedup
from pairdist.llm import textcore as tc

DOCS = "doc_id long, text string, context long, node long, low int, blocks int, cluster int"
PATH = _tokenizer_assets.path("word_bpe_49k.json")


def documents(spark, rows):
    return spark.createDataFrame([(i, t, 1, 2, 3, 4, 5) for i, t in rows], DOCS)


def sentence(rng, n):
    return " ".join("".join(rng.choices("abcdefgh", k=rng.randint(2, 7))) for _ in range(n))


def texts_with_copies(seed):
    rng = random.Random(seed)
    base = [sentence(rng, rng.randint(5, 200)) for _ in range(60)]
    passage = sentence(rng, 70)
    out = list(base)
    for t in base[:20]:
        w = t.split()
        for _ in range(rng.randint(1, 6)):
            v = list(w)
            for _ in range(rng.randint(0, 3)):
                v[rng.randrange(len(v))] = "changed"
            out.append(" ".join(v))
    out += [sentence(rng, 20) + " " + passage + " " + sentence(rng, 20) for _ in range(15)]
    out += ["ab" * 400, "x" * 900, "Ab " * 300, "é" * 150, "", "one two", "One TWO", passage[:199], "\x00" * 450, "\x00" * 449 + "a"]
    rows = list(enumerate(out)) + [(1000, None), (3, out[3]), (2000, out[10])]
    rng.shuffle(rows)
    return rows


def plain_repeats(rows, keep):
    raw = [(i, (t or "").encode()) for i, t in rows]
    n = Counter(b[k : k + 200] for _, b in raw for k in range(len(b) - 199))
    seen, out = set(), {}
    for i, b in sorted(raw, key=lambda x: x[0]):
        mark = bytearray(len(b))
        for k in range(len(b) - 199):
            w = b[k : k + 200]
            if n[w] > 1 if keep == "none" else w in seen:
                mark[k : k + 200] = b"\1" * 200
            seen.add(w)
        kept = bytes(x for x, m in zip(b, mark, strict=True) if not m)
        out[i] = (len(b), sum(mark), sum(m and (not k or not mark[k - 1]) for k, m in enumerate(mark)), hashlib.sha256(kept).hexdigest())
    return out


@pytest.mark.parametrize("contexts", [32_768, 3])
def test_repeated_strings(spark, monkeypatch, contexts):
    monkeypatch.setattr(suffix_dedup, "CONTEXTS", contexts)
    rows = texts_with_copies(5)
    docs = documents(spark, rows)
    want = plain_repeats(rows, "none")
    got = suffix_dedup.find(docs).collect()
    assert len(got) == len(rows)
    assert all((r.n_bytes, r.n_removed, r.n_spans, r.kept_sha256) == want[r.doc_id] for r in got)
    assert suffix_dedup.find(docs.limit(0)).count() == 0


def test_repeated_strings_keep_first(spark):
    rows = [r for r in texts_with_copies(6) if r[0] != 3] + [(None, "q" * 10)]
    want = plain_repeats([r for r in rows if r[0] is not None], "first")
    for r in suffix_dedup.find(documents(spark, rows), keep="first", with_text=True).collect():
        if r.doc_id is not None:
            assert (r.n_bytes, r.n_removed, r.n_spans, r.kept_sha256) == want[r.doc_id]
            assert hashlib.sha256(r.kept_bytes).hexdigest() == r.kept_sha256


def shared_length(a, b):
    return next((k for k, (x, y) in enumerate(zip(a, b, strict=False)) if x != y), min(len(a), len(b)))


@pytest.mark.parametrize("steps", [48, 1])
def test_longest_previous_factors(monkeypatch, steps):
    monkeypatch.setattr(suffix_dedup, "STEPS", steps)
    rng = random.Random(steps)
    texts = [b"abcabcabxabcab", b"a" * 40, b"x", bytes(rng.choices(b"ab", k=90)), b"".join(b"ab%02d" % k for k in range(30))]
    for text in texts:
        order = sorted(range(len(text)), key=lambda i: text[i:])
        common = [0, *(shared_length(text[a:], text[b:]) for a, b in zip(order, order[1:], strict=False))]
        for least in (1, 3):
            got = suffix_dedup.longest_previous_factors(np.array(order), np.array(common), least)
            want = [max((shared_length(text[i:], text[j:]) for j in range(i)), default=0) for i in order]
            assert got.tolist() == [x if x >= least else 0 for x in want]


def test_suffix_orders_of_aligned_strings():
    rng = random.Random(3)
    rows = [bytes(rng.choices(b"abc", k=12)) for _ in range(40)]
    rows += [rows[0], rows[1][:6] + rows[2][6:]]
    table = np.array([list(r) for r in rows], np.uint16)
    table[5, :4] = table[6, 9:] = table[7, 9:] = 256
    seen = 0
    for c, order, common in suffix_dedup.suffix_orders(np.ascontiguousarray(table.T)):
        tails = [tuple(table[i, c:].tolist()) for i in order]
        assert tails == sorted(tails) and common[0] == 0
        for k in range(1, len(tails)):
            n = shared_length(tails[k - 1], tails[k])
            assert common[k] == min(n, (*tails[k][:n], 256).index(256))
        factors = suffix_dedup.longest_previous_factors(order, common)
        for k, i in enumerate(order.tolist()):
            mine = tails[k]
            cut = [shared_length(mine, tuple(table[j, c:].tolist())) for j in range(i)]
            assert factors[k] == max((min(n, (*mine[:n], 256).index(256)) for n in cut), default=0)
        seen += 1
    assert seen == 12


def shingles(text):
    lowered = (text or "").translate({c: c + 32 for c in range(65, 91)})
    w = lowered.encode().split()
    return frozenset(tuple(w[k : k + 5]) for k in range(len(w) - 4)) if len(w) >= 5 else frozenset([tuple(w)] if w else [])


def plain_components(rows, share):
    sets = {i: shingles(t) for i, t in rows}
    up = {i: i for i in sets}

    def root(x):
        while up[x] != x:
            x = up[x]
        return x

    ids = list(sets)
    for k, a in enumerate(ids):
        for b in ids[k + 1 :]:
            n = len(sets[a] & sets[b])
            if n and 100 * n >= share * (len(sets[a]) + len(sets[b]) - n):
                up[max(root(a), root(b))] = min(root(a), root(b))
    return sets, {i: root(i) for i in ids}


@pytest.mark.parametrize(("share", "members", "volume"), [(85, 16_384, 4_000_000), (80, 2, 300)])
def test_near_duplicates(spark, monkeypatch, share, members, volume):
    monkeypatch.setattr(near_dup, "KEY_MEMBERS", members)
    monkeypatch.setattr(near_dup, "CLUSTER_SHINGLES", volume)
    rows = texts_with_copies(7)
    sets, want = plain_components(rows, share)
    docs = documents(spark, rows + [(None, rows[0][1])])
    got = near_dup.find(docs, share).collect()
    assert len(got) == len(rows) + 1
    for r in got:
        if r.doc_id is None:
            assert r.component_id is None and r.kept
        else:
            assert (r.n_shingles, r.component_id, r.kept) == (len(sets[r.doc_id]), want[r.doc_id], want[r.doc_id] == r.doc_id)
    kept = near_dup.deduplicated(docs, share)
    assert kept.columns == docs.columns
    assert {r.doc_id for r in kept.collect()} == {i for i, c in want.items() if i == c} | {None}
    assert near_dup.find(docs.limit(0)).count() == 0


def test_sql_of_near_duplicates():
    rows = texts_with_copies(8)
    sets, want = plain_components(rows, 85)
    db = duckdb.connect()
    db.execute("create table documents (doc_id bigint, text varchar)")
    db.executemany("insert into documents values (?, ?)", [list(r) for r in [*rows, (None, rows[0][1])]])
    got = db.execute(queries.oracle_sql()["op7_near_duplicates"]).fetchall()
    assert len(got) == len(rows) + 1 and (None, len(shingles(rows[0][1])), None, True) in got
    assert all((n, c, kept) == (len(sets[i]), want[i], want[i] == i) for i, n, c, kept in got if i is not None)


def test_components_of_a_path(spark):
    edges = spark.createDataFrame([(i, i + 1) for i in range(40)] + [(100, 101), (100, 100)], "a long, b long")
    got = {r.node: r.component for r in components.components(edges).collect()}
    assert got == {**{i: 0 for i in range(41)}, 100: 100, 101: 100}


def test_leaks_exact_and_edited(spark):
    rng = random.Random(3)
    items = [(k, sentence(rng, 40).replace("a", "é")) for k in range(8)] + [(8, "two words"), (9, None), (10, "")]
    words = items[1][1].split()
    for k in (5, 15, 22, 33):
        words[k] = "other"
    del words[28]
    rows = [(0, sentence(rng, 60) + " " + items[0][1].upper() + ". " + sentence(rng, 60)), (1, sentence(rng, 30) + " " + " ".join(words)), (2, sentence(rng, 300)), (3, None), (4, ""), (5, items[2][1][:60]), (None, items[3][1])]
    rows += [(10 + k, sentence(rng, 5) + " " + items[4][1]) for k in range(60)]
    bench = spark.createDataFrame([(i, t, 1) for i, t in items], "item_id long, text string, doc_id int")
    docs = documents(spark, rows)
    got = decontaminate.find(docs, bench).collect()
    pairs = {(r.doc_id, r.item_id) for r in got}
    assert {(0, 0), (1, 1), (None, 3)} | {(10 + k, 4) for k in range(60)} == {p for p in pairs if p[1] != 8}
    exact = next(r for r in got if r.doc_id == 0)
    assert (exact.score, exact.first_word, exact.end_word) == (1.0, 60, 100)
    assert 0.5 < next(r for r in got if r.doc_id == 1).score < 1
    left = decontaminate.clean(docs, bench)
    assert left.columns == docs.columns and {2, 3, 4, 5} <= {r.doc_id for r in left.collect()} <= {2, 3, 4, 5, None}
    assert decontaminate.find(docs, bench.limit(0)).count() == 0 and decontaminate.find(docs.limit(0), bench).count() == 0


def test_alignment_equals_a_plain_table():
    rng = np.random.default_rng(0)
    for _ in range(30):
        a, b = rng.integers(0, 4, rng.integers(1, 12)), rng.integers(0, 4, rng.integers(1, 20))
        h = np.zeros((len(a) + 1, len(b) + 1))
        for i in range(1, len(a) + 1):
            for j in range(1, len(b) + 1):
                h[i, j] = max(0, h[i - 1, j - 1] + (1.0 if a[i - 1] == b[j - 1] else -0.5), h[i - 1, j] - 0.5, h[i, j - 1] - 0.5)
        assert decontaminate.align(a, b)[0] == h.max()


TEXTS = ["", None, "a\x1cb  c\xa0d", "İstanbul ΣΑΣ ς é x", "<|endoftext|>hi <|startoftext|>", "it's 'S don't a\x85b,c.d!?", "日本 語 ０１２ ½ ...", " ́a b", "Word. " * 9000, "x" * 5000]


def test_packing_is_exact_and_gapless(spark):
    from tokenizers import Tokenizer

    plain = Tokenizer.from_file(PATH)
    rows = list(enumerate(TEXTS)) + [(0, ""), (None, "null id"), (8, TEXTS[8])]
    docs = documents(spark, rows)
    got = packing.pack(docs, PATH).collect()
    by_doc, places = {}, {}
    for r in got:
        by_doc.setdefault(r.doc_id, []).append(r)
        places.setdefault(r.sequence_id, []).append((r.offset, r.length))
    for i, t in rows:
        ids = np.array(plain.encode(t or "", add_special_tokens=False).ids + [1], "<u4")
        want = Counter((p, p * 4096, len(ids[p * 4096 :][:4096]), zlib.crc32(ids[p * 4096 :][:4096].tobytes())) for p in range(-(-len(ids) // 4096)))
        copies = sum(j == i for j, _ in rows)
        assert Counter((r.piece, r.start, r.length, r.ids_crc32) for r in by_doc[i]) == Counter({k: copies for k in want})
    for own in places.values():
        own.sort()
        assert own[0][0] == 0 and all(a + n == b for (a, n), (b, _) in zip(own, own[1:], strict=False)) and sum(n for _, n in own) <= 4096
    total = sum(r.length for r in got)
    assert len(places) == -(-total // 4096)
    assert packing.pack(docs.limit(0), PATH).count() == 0


def test_bin_completion_beats_or_equals_best_fit_and_is_optimal_on_small_sets():
    def optimum(sizes, capacity):
        best = [len(sizes)]

        def go(k, bins):
            if len(bins) >= best[0]:
                return
            if k == len(sizes):
                best[0] = len(bins)
                return
            for b in sorted(set(bins)):
                if b + sizes[k] <= capacity:
                    rest = list(bins)
                    rest[rest.index(b)] += sizes[k]
                    go(k + 1, rest)
            go(k + 1, [*bins, sizes[k]])

        go(0, [])
        return best[0]

    rng = random.Random(2)
    for _ in range(25):
        sizes = sorted((rng.randint(15, 70) for _ in range(11)), reverse=True)
        counts = Counter(sizes)
        found = packing.complete(counts, 100)
        used = Counter()
        for filling, times in found:
            assert sum(n * k for n, k in filling) <= 100
            for n, k in filling:
                used[n] += k * times
        assert used == counts
        n = sum(t for _, t in found)
        assert packing.lower_bound(counts, 100) <= n <= sum(t for _, t in packing.best_fit(counts, 100))
        assert n == optimum(sizes, 100)


def test_long_text_in_one_slice():
    text = "word " * 600_000
    t = next(tc.slices(pa.array([text, "x"])))
    assert t.n == 1 and len(tc.words(t).start) == 600_000


def test_pipeline(spark):
    import corpus_pipeline as pipe

    d = "/root/testdata/sf0.001"
    docs = spark.read.parquet(f"{d}/documents.parquet")
    for name, stage in pipe.STAGES[:-1]:
        docs = pipe.materialise(stage(spark, docs, d), "stage")
        assert docs.columns == ["doc_id", "text", "lang", "source", "n_chars"], name
    kept = {r.doc_id for r in docs.collect()}
    out = pipe.run(spark, d).collect()
    assert {r.doc_id for r in out} == kept and 100 < len(kept) < 200


def test_packing_search_has_the_same_budget_at_every_number_of_lengths():
    rng = random.Random(5)
    counts = Counter(rng.randint(700, 2000) for _ in range(6000))
    found = packing.complete(counts)
    used = Counter()
    for filling, times in found:
        assert sum(n * k for n, k in filling) <= packing.CAPACITY
        for n, k in filling:
            used[n] += k * times
    assert len(counts) > 1200 and used == counts
    assert sum(t for _, t in found) <= sum(t for _, t in packing.best_fit(counts)) - 40


def test_search_to_the_end_finds_the_optimum_and_beats_best_fit():
    rng = np.random.default_rng(3)
    won = 0
    for _ in range(40):
        lengths, number = np.unique(rng.integers(15, 60, 16), return_counts=True)
        counts = dict(zip(lengths.tolist(), number.tolist(), strict=True))
        size = lambda fillings: sum(t for _, t in fillings)
        exact = size(packing.complete(counts, 100, nodes=None))
        assert packing.lower_bound(counts, 100) <= exact <= size(packing.best_fit(counts, 100))
        assert exact == fewest(np.repeat(lengths, number).tolist()[::-1], 100)
        won += exact < size(packing.best_fit(counts, 100))
    assert won
    lengths, number = np.unique(rng.choice(rng.choice(np.arange(700, 2001), 1050, False), 3000), return_counts=True)
    counts = dict(zip(lengths.tolist(), number.tolist(), strict=True))
    assert len(counts) > 900 and size(packing.complete(counts)) < size(packing.best_fit(counts))


def fewest(lengths, capacity):
    """The fewest sequences, by trying all placements of pieces in descending order."""
    best = len(lengths)

    def place(i, rooms):
        nonlocal best
        if len(rooms) >= best:
            return
        if i == len(lengths):
            best = len(rooms)
            return
        for room in set(rooms):
            if room >= lengths[i]:
                place(i + 1, sorted([*rooms[: rooms.index(room)], *rooms[rooms.index(room) + 1 :], room - lengths[i]]))
        place(i + 1, sorted([*rooms, capacity - lengths[i]]))

    place(0, [])
    return best


def test_all_fillings_come_forth():
    left = [0] * 101
    for n in (60, 40, 30, 20, 11, 10, 9):
        left[n] = 3
    found = [f for lot in packing._fillings(left, [9, 10, 11, 20, 30, 40, 60], 100, lambda: 100) for f in lot]
    assert {f for room, f in found if not room} == {((60, 1), (40, 1)), ((60, 1), (30, 1), (10, 1)), ((60, 1), (20, 2)), ((60, 1), (20, 1), (11, 1), (9, 1)), ((60, 1), (20, 1), (10, 2)), ((60, 1), (11, 2), (9, 2)), ((60, 1), (11, 1), (10, 2), (9, 1))}
