"""The operators against brute force on small tables with nulls, empties, repeats, ties, clashing columns."""

import hashlib
import re
import zlib

import numpy as np
import pytest

_tokenizer_assets = pytest.importorskip("switchscan._tokenizer_assets")

from pyspark.sql import functions as F  # noqa: E402

from switchscan.llm import decontaminate, embeddings, jaccard, language, lines, mixing, pii, quality, sharding, tokens  # noqa: E402
from switchscan.llm.components import components  # noqa: E402

WORDS = "alpha beta gamma delta epsilon zeta eta theta iota kappa lambda mu nu xi omicron pi rho sigma tau upsilon".split()
SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, size long, h string, score double, cls int, q string"


def text(seed, n):
    rng = np.random.default_rng(seed)
    return " ".join(rng.choice(WORDS, n))


def corpus():
    """Whole copies, near copies, null, empty, blank, long, a hot source, a null source, a repeated row."""
    base = text(1, 60)
    out = [(i, text(100 + i, 30 + i % 50)) for i in range(40)]
    out += [(100 + i, base) for i in range(20)]
    out += [(200 + i, base.replace("alpha", f"x{i}", 1)) for i in range(6)]
    out += [(300, None), (301, ""), (302, " \t\n "), (303, "one two"), (304, "ONE two"), (305, text(9, 3000)), (5, text(105, 35)), (5, text(105, 35))]
    return [(i, t, "en", None if i % 11 == 0 else ("hot" if i % 3 else f"s{i % 4}"), len(t or ""), 7, "h", 0.5, 1, "q") for i, t in out]


@pytest.fixture(scope="module")
def docs(spark):
    return spark.createDataFrame(corpus(), SCHEMA).repartition(3)


@pytest.fixture(scope="module")
def empty(spark):
    return spark.createDataFrame([], SCHEMA)


def n_words(t):
    return len(re.findall(r"[^\x20\x09-\x0D]+", t or ""))


def fill(sizes, weights, budget):
    """Targets by rounds of sharing what is above three times a size."""
    target, left, free = dict.fromkeys(sizes, 0.0), budget, set(sizes)
    while free:
        total = sum(weights[s] for s in free)
        over = [s for s in free if left * weights[s] / total >= 3 * sizes[s]]
        if not over:
            for s in free:
                target[s] = left * weights[s] / total
            break
        for s in over:
            target[s] = 3.0 * sizes[s]
            left -= target[s]
            free.discard(s)
    return target


def test_mixing(docs, empty):
    got = mixing.mix_sources(docs).collect()
    rows = corpus()
    assert sorted((r.doc_id, r["size"]) for r in got) == sorted((r[0], n_words(r[1])) for r in rows)
    sizes = {}
    for r in rows:
        sizes[r[3]] = sizes.get(r[3], 0) + n_words(r[1])
    order = sorted((s for s in sizes if s is not None)) + [None]
    want = fill(sizes, {s: 1 + k % 3 for k, s in enumerate(order)}, sum(sizes.values()))
    source = {r[0]: r[3] for r in rows}
    taken = {}
    for r in got:
        s = source[r.doc_id]
        assert r.target == pytest.approx(want[s]) and r.source_size == sizes[s] and r.taken <= 3 * r["size"]
        taken[s] = taken.get(s, 0) + r.taken
    for s in sizes:
        assert abs(taken[s] - want[s]) <= max(n_words(r[1]) for r in rows if r[3] == s)
    kept = mixing.mix_sources(docs, keep_text=True).collect()
    assert {(r["size_"], r.score, r.cls, r.h) for r in kept} == {(7, 0.5, 1, "h")} and sorted((r.doc_id, r.taken) for r in kept) == sorted((r.doc_id, r.taken) for r in got)
    again = mixing.mix_sources(docs.repartition(2)).collect()
    assert sorted((r.doc_id, r.taken) for r in again) == sorted((r.doc_id, r.taken) for r in got)
    assert mixing.mix_sources(empty).count() == 0


def shape(got, shards):
    by = {}
    for r in got:
        by.setdefault(r.shard, []).append(r)
    assert all(sorted(r.slot for r in rows) == list(range(len(rows))) for rows in by.values())
    return [sum(r["size"] for r in by.get(k, [])) for k in range(shards)]


def test_sharding(docs, empty):
    got = sharding.shard_rows(docs, shards=5).collect()
    rows = corpus()
    assert sorted((r.doc_id, r["size"], r.text_crc32) for r in got) == sorted((r[0], len((r[1] or "").encode()) + 16, zlib.crc32((r[1] or "").encode())) for r in rows)
    sizes = shape(got, 5)
    assert max(sizes) - min(sizes) <= 2 * max(r["size"] for r in got) and {r.law for r in got} == {"bytes"} and {r.grown_shard for r in got} == {None}
    assert sharding.shard_rows(empty).count() == 0
    kept = sharding.shard_rows(docs, shards=5, keep_text=True)
    assert {"doc_id", "text", "lang", "source", "n_chars", "shard", "slot", "h"} <= set(kept.columns) and kept.count() == len(rows)
    assert {(r["size_"], r.h, r.cls) for r in kept.collect()} == {(7, "h", 1)}


def test_sharding_in_many_runs(spark, monkeypatch):
    """Gapless slots where a frequent text and one far id share shards of many runs."""
    monkeypatch.setattr(sharding, "RUN_ROWS", 20)
    rows = [(i, "same text") for i in range(1500)] + [(1 << 62, "same text")] + [(2000 + i, f"text {i}") for i in range(500)] + [(None, None), (None, "x")]
    got = sharding.shard_rows(spark.createDataFrame(rows, "doc_id long, text string"), shards=6).collect()
    assert len(got) == len(rows)
    sizes = shape(got, 6)
    assert max(sizes) - min(sizes) <= 60
    # splitters against a plain sort: no shard further from its share than the stated hundredth and a row
    ends = np.cumsum(sizes)
    total = sum(sizes)
    assert all(abs(ends[k] - total * (k + 1) / 6) <= 0.01 * total / 6 + 30 for k in range(6))


def test_sharding_cuts_one_frequent_text(spark):
    got = sharding.shard_rows(spark.createDataFrame([(i, "same text") for i in range(1000)], "doc_id long, text string"), shards=8).collect()
    assert {r.shard for r in got} == set(range(8))
    sizes = shape(got, 8)
    assert max(sizes) - min(sizes) <= 25


def test_tokens_round_trip(spark, docs, empty):
    from tokenizers import Tokenizer

    path = _tokenizer_assets.path("word_bpe_49k.json")
    plain = Tokenizer.from_file(path)
    odd = ["a b It's, don't.. Foo's! <|endoftext|> x", "ΣΑΣ Σ, İx", "12 a1_b .,. ., __ a'", "\x1cab cd", "é ́x ½ Å", "日本語、テスト", "x" * 3000 + "!!"]
    df = docs.unionByName(spark.createDataFrame([(400 + i, t, *corpus()[0][2:]) for i, t in enumerate(odd)], SCHEMA))
    got = sorted(map(tuple, tokens.tokenize_corpus(df, path).collect()))
    want, at = [], 0
    for i, t in sorted(((r.doc_id, r.text or "") for r in df.collect())):
        ids = np.asarray(plain.encode(t, add_special_tokens=False).ids + [1], "<u4")
        want.append((i, at, len(ids), zlib.crc32(ids.tobytes())))
        at += len(ids)
    assert got == sorted(want)
    assert tokens.tokenize_corpus(empty, path).count() == 0


@pytest.mark.parametrize("bits", [True, False])
@pytest.mark.parametrize("n", [0, 1, 7, 65536, 70000])
@pytest.mark.parametrize("top", [49408, 1 << 31])
def test_plane_files(bits, n, top):
    from switchscan.llm import planefile

    ids = np.random.default_rng(n).integers(0, top, n, dtype=np.uint32)
    f = planefile.PlaneFile(planefile.encode([3, -4, None], [n, 0, 0], ids, bits))
    assert f.ids(0, n).tolist() == ids.tolist() and f.doc_ids[f.known].tolist() == [3, -4] and f.known.tolist() == [True, True, False]
    assert f.ids(n // 3, n // 2).tolist() == ids[n // 3 : n // 2].tolist()


def test_word_encoder_forgets_and_learns_again(monkeypatch):
    """Words of all lengths and kinds, also when the memory is dropped between calls."""
    monkeypatch.setattr(tokens, "KEPT", 50)
    encoder = tokens.WordEncoder(_tokenizer_assets.path("word_bpe_49k.json"))
    rng = np.random.default_rng(6)
    letters = list("abcdeé日ß$#'1!.,x×÷̂\x00\x7f") + [" "] * 6
    texts = ["".join(rng.choice(letters, int(rng.integers(0, 400)))) for _ in range(300)] + ["a" * n for n in range(1, 40)] + ["é" * n + "." for n in range(1, 20)] + [None, "", " ", "."]
    for i in range(0, len(texts), 60):
        part = texts[i : i + 60]
        assert [x.tolist() for x in encoder.encode(part)] == [encoder.plain(t or "").tolist() for t in part]


def test_token_files_keep_null_and_extreme_ids(spark):
    path = _tokenizer_assets.path("word_bpe_49k.json")
    rows = [(None, "one two"), (-(1 << 63), "three"), ((1 << 60) + 1, None), (5, "four"), (5, "four"), (None, "")]
    got = sorted(map(tuple, tokens.tokenize_corpus(spark.createDataFrame(rows, "doc_id long, text string"), path).collect()), key=lambda r: r[1])
    assert [r[0] for r in got] == [None, None, -(1 << 63), 5, 5, (1 << 60) + 1] and [r[2] for r in got][0] == 1


def doc_words(t):
    low = "".join(c.lower() if "A" <= c <= "Z" else c for c in (t or ""))
    return re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", low)


def contamination(rows, items):
    out = []
    for i, t in rows:
        w, hit, found = doc_words(t), set(), set()
        for item, words in items:
            b = doc_words(words)
            n = min(len(b), 13)
            grams = {tuple(b[k : k + n]) for k in range(len(b) - n + 1)} if n else set()
            for k in range(len(w) - n + 1) if n else ():
                if tuple(w[k : k + n]) in grams:
                    hit |= set(range(k, k + n))
                    found.add(str(item))
        out.append((i, len(w), len(hit), len(found), hashlib.sha256(",".join(sorted(found)).encode()).hexdigest(), bool(hit) and 20 * len(hit) >= len(w)))
    return sorted(out)


def test_decontamination(spark, docs, empty):
    passage = text(50, 40)
    rows = [(r[0], r[1]) for r in corpus()] + [(500, f"{text(51, 20)} {passage.upper()} {text(52, 20)}"), (501, " ".join(passage.split()[5:18])), (502, " ".join(passage.split()[5:17])), (503, "É é ß one two"), (504, passage + " " + passage)]
    items = [(1, passage), (2, passage), (10, "one two"), (3, None), (4, "..."), (5, text(105, 35)), (6, "ß"), (7, " ".join(passage.split()[3:25]))]
    d = spark.createDataFrame(rows, "doc_id long, text string")
    b = spark.createDataFrame(items, "item_id long, text string")
    got = decontaminate.find_contamination(d, b).drop("text_hash")
    assert sorted(map(tuple, got.collect())) == contamination(rows, items)
    none = spark.createDataFrame([], "item_id long, text string")
    assert {(r.n_hit, r.contaminated) for r in decontaminate.find_contamination(docs, none).collect()} == {(0, False)}
    assert decontaminate.find_contamination(empty, b).count() == 0


def jaccard_brute(rows):
    def shingles(t):
        w = re.findall(r"[^\x20\x09-\x0D]+", "".join(c.lower() if "A" <= c <= "Z" else c for c in (t or "")))
        return frozenset(tuple(w[k : k + 5]) for k in range(len(w) - 4)) if len(w) >= 5 else frozenset([tuple(w)] if w else [])

    sets, root = {}, {}
    for i, t in rows:
        sets[i], root[i] = shingles(t), i

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    for i in sets:
        for j in sets:
            if i < j and sets[i] and 100 * len(sets[i] & sets[j]) >= 80 * len(sets[i] | sets[j]):
                a, b = find(i), find(j)
                root[max(a, b)] = min(a, b)
    return sorted((i, len(sets[i]), find(i)) for i, _ in rows)


def test_jaccard(docs, empty):
    got = sorted(map(tuple, jaccard.jaccard_groups(docs).collect()))
    assert got == jaccard_brute([(r[0], r[1]) for r in corpus()])
    assert jaccard.jaccard_groups(empty).count() == 0


def test_jaccard_leaves_what_is_still_read(docs, monkeypatch):
    """Keys, edges and blocks go when the groups are known; only what the result reads stays on disk."""
    names, gone = [], []
    from switchscan.llm import blocks, storage

    def kept(df, name):
        out = storage.materialize(df, name)
        names.append((out._switchscan_path, name))
        return out

    def dropped(df):
        gone.append(df._switchscan_path)
        storage.release(df)

    for module in (jaccard, blocks):
        monkeypatch.setattr(module, "materialize", kept)
        monkeypatch.setattr(module, "release", dropped)
    got = jaccard.jaccard_groups(docs)
    left = {name for path, name in names if path not in gone}
    assert left == {"jaccard-sets", "jaccard-classes", "jaccard-meetings", "jaccard-links"}
    assert sorted(map(tuple, got.collect())) == jaccard_brute([(r[0], r[1]) for r in corpus()])


def test_jaccard_blocks(spark, monkeypatch):
    """The same groups when components are cut into small blocks."""
    monkeypatch.setattr(jaccard, "BLOCK_DOCS", 3)
    base, rows = text(1, 80).split(), []
    for i in range(60):
        rng = np.random.default_rng(i)
        w = list(base)
        for k in rng.choice(80, rng.integers(0, 4), replace=False):
            w[k] = f"y{rng.integers(1000)}"
        rows.append((i, " ".join(w)))
    got = sorted(map(tuple, jaccard.jaccard_groups(spark.createDataFrame(rows, "doc_id long, text string")).collect()))
    assert got == jaccard_brute(rows)


def test_trie_against_sets():
    for seed in range(80):
        rng = np.random.default_rng(seed)
        base = rng.integers(0, 1 << 62, int(rng.choice([1, 2, 5, 30, 80])), dtype=np.uint64)
        sets = {}
        for _ in range(30):
            s = np.unique(np.concatenate((base[rng.random(len(base)) > rng.choice([0, 0.05, 0.1, 0.2])], rng.integers(0, 1 << 62, int(rng.choice([0, 1, 3, 8])), dtype=np.uint64))))
            if len(s):
                sets[s.tobytes()] = s
        sets = list(sets.values())
        if not sets:
            continue
        trie = jaccard.Trie(sets)
        for s in sets:
            want = {k for k, x in enumerate(sets) if 100 * len(np.intersect1d(s, x)) >= 80 * len(np.union1d(s, x))}
            assert set(trie.probe(s).tolist()) == want
            assert all(jaccard.may_link(jaccard.sketch_of(s), jaccard.sketch_of(sets[k])) for k in want)


def test_components(spark):
    rng = np.random.default_rng(2)
    edges = [(int(a), int(b)) for a, b in rng.integers(0, 200, (120, 2))] + [(k, k + 1) for k in range(300, 340)]
    got = dict(map(tuple, components(spark.createDataFrame(edges, "u long, v long")).collect()))
    root = {i: i for e in edges for i in e}
    for _ in range(len(edges)):
        for a, b in edges:
            root[a] = root[b] = min(root[a], root[b])
    assert got == {i: r for i, r in root.items() if any(i in e and e[0] != e[1] for e in edges)}


def test_embeddings(spark):
    rng = np.random.default_rng(4)
    x = rng.standard_normal((60, 16))
    rows = [(i, [float(e) for e in v], i % 3) for i, v in enumerate(x)]
    rows += [(100 + i, [float(e) for e in x[i % 5] + 0.03 * rng.standard_normal(16)], (i % 5) % 3) for i in range(30)]
    rows += [(200 + i, rows[0][1], 0) for i in range(5)] + [(210, [2 * e for e in rows[0][1]], 0), (211, rows[0][1], 1)]
    bad = [(300, None, 0), (301, [], 0), (302, [0.0] * 16, 0), (303, [float("nan")] * 16, 0), (304, [None] + [1.0] * 15, 0), (305, rows[0][1], None), (306, [float("inf")] * 16, 0)]
    df = spark.createDataFrame(rows + bad, "vec_id long, embedding array<double>, label int")
    got = {r.vec_id: r for r in embeddings.near_duplicates(df).collect()}
    v = np.array([r[1] for r in rows])
    v /= np.linalg.norm(v, axis=1, keepdims=True)
    close = (v @ v.T >= 0.93) & (np.array([r[2] for r in rows])[:, None] == np.array([r[2] for r in rows])[None, :])
    np.fill_diagonal(close, False)
    comp = np.array([r[0] for r in rows])
    for _ in range(20):
        comp = np.array([min([comp[i], *comp[close[i]]]) for i in range(len(rows))])
    assert {r[0]: (int(close[i].sum()), int(comp[i])) for i, r in enumerate(rows)} == {r[0]: (got[r[0]].n_links, got[r[0]].component_id) for r in rows}
    assert all((got[b[0]].n_links, got[b[0]].component_id, got[b[0]].kept) == (0, b[0], True) for b in bad)
    assert embeddings.near_duplicates(df.limit(0)).count() == 0


def edit(a, b):
    row = list(range(len(b) + 1))
    for i, x in enumerate(a, 1):
        new = [i]
        for j, y in enumerate(b, 1):
            new.append(min(row[j] + 1, new[-1] + 1, row[j - 1] + (x != y)))
        row = new
    return row[-1]


def test_bit_parallel_distance(spark):
    """Exact up to the bound, above it beyond; one line is at most two characters longer."""
    rng = np.random.default_rng(3)
    pairs = []
    for _ in range(400):
        a = list(rng.choice(list("abé😀"[: int(rng.integers(2, 5))]), int(rng.integers(9, 90))))
        b = list(a)
        for _ in range(int(rng.integers(0, 5))):
            p, kind = int(rng.integers(len(b))), int(rng.integers(3))
            b[p : p + (kind != 0)] = ["x"] if kind < 2 else []
        a, b = sorted(("".join(a), "".join(b)), key=len)
        if len(b) - len(a) <= 2 and len(a) >= 7:
            pairs.append((a, b))
    struct = lambda c: F.struct(F.col(c).alias("line"), F.char_length(c).alias("n"))
    df = spark.createDataFrame(pairs, "a string, b string").select("a", "b", struct("a").alias("x"), struct("b").alias("y"))
    got = df.select("a", "b", lines.distance(F.col("x"), F.col("y"), 2).alias("d")).collect()
    assert {edit(r.a, r.b) for r in got} >= {0, 1, 2, 3, 4}
    assert all(r.d == edit(r.a, r.b) if edit(r.a, r.b) <= 2 else r.d > 2 for r in got)


@pytest.mark.parametrize("few, block", [(16, 64), (2, 3), (0, 1)])
def test_lines(spark, empty, few, block, monkeypatch):
    """Also with most segments met in later rounds, and in blocks."""
    monkeypatch.setattr(lines, "FEW", few)
    monkeypatch.setattr(lines, "BLOCK", block)
    rng = np.random.default_rng(8)

    def near(t, k):
        t = list(t)
        for _ in range(k):
            p = int(rng.integers(len(t) + 1))
            if rng.random() < 0.5:
                t.insert(p, "é")
            elif t:
                t.pop(min(p, len(t) - 1))
        return "".join(t)

    base = ["".join(rng.choice(list("abcé "), n)) for n in (1, 5, 10, 12, 19, 20, 21, 25, 40, 60)]
    rows = [(i, "\n".join(near(base[int(rng.integers(10))], int(rng.choice([0, 0, 1, 2, 3]))) for _ in range(int(rng.integers(7))))) for i in range(60)] + [(200, None), (201, ""), (202, " \n\t")]
    first, keep = {}, {}
    for d, t in rows:
        for line in (t or "").split("\n"):
            if line.strip(" \t\r"):
                first.setdefault(line, d)
    gone = {a for a in first for b in first if a != b and abs(len(a) - len(b)) <= 2 and (first[a], a) > (first[b], b) and edit(a, b) <= min(2, max(len(a), len(b)) // 10)}
    for d, t in rows:
        seen, out = set(), []
        for p, line in enumerate((t or "").split("\n")):
            if line.strip(" \t\r"):
                if line in seen or first[line] != d or line in gone:
                    out.append(str(p))
                seen.add(line)
        keep[d] = ",".join(out)
    got = {r.doc_id: r.dropped for r in lines.dedup_lines(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got == keep
    assert lines.dedup_lines(empty).count() == 0


def test_lines_of_nine_and_ten(spark):
    """The stated rule alone, with no length cut: 9 against 10 characters is a tenth, 8 against 9 is not."""
    texts = ["abcdefghi", "abcdefghij", "abcdefgxij", "abcdefgh", "klmnopqrst", "klmnopqrs", "lmnopqrst", "klmnoqrst", "uvwxyzuvw", "uvwxyzuvx", "uvwxyzuvwé"]
    rows = list(enumerate(texts))
    gone = {i for i, a in rows for j, b in rows if j < i and edit(a, b) <= min(2, max(len(a), len(b)) // 10)}
    got = {r.doc_id for r in lines.dedup_lines(spark.createDataFrame(rows, "doc_id long, text string")).collect() if r.n_near}
    assert got == gone and gone >= {1, 5, 6, 7, 10} and 3 not in gone and 9 not in gone


@pytest.mark.parametrize("few", [16, 0])
def test_lines_by_the_rule_alone(spark, few, monkeypatch):
    """Lines around the shortest that can link, against brute force without a length cut."""
    monkeypatch.setattr(lines, "FEW", few)
    rng = np.random.default_rng(11)
    base = ["".join(rng.choice(list("abcde"), n)) for n in (8, 9, 10, 11, 19, 20, 21)]
    texts = sorted({b[:p] + str(x) + b[p + k :] for b in base for p in range(0, len(b), 2) for k in (0, 1) for x in ("", "é")})
    rows = [(int(i), t) for i, t in zip(rng.permutation(len(texts)), texts)]
    gone = {i for i, a in rows for j, b in rows if j < i and abs(len(a) - len(b)) <= 2 and edit(a, b) <= min(2, max(len(a), len(b)) // 10)}
    got = {r.doc_id for r in lines.dedup_lines(spark.createDataFrame(rows, "doc_id long, text string")).collect() if r.n_near}
    assert got == gone and any(len(t) == 9 for i, t in rows if i in gone)


def test_frequent_segment_does_not_make_pairs(spark, monkeypatch):
    """Lines that share a third and differ in the rest: neither rows nor comparisons grow faster than lines."""
    seen = {}
    keep = lines.materialize

    def watched(df, name):
        out = keep(df, name)
        seen[name] = out
        return out

    monkeypatch.setattr(lines, "materialize", watched)
    made = []
    for size in (500, 1000, 2000):
        rng = np.random.default_rng(9)
        rows = [(i, "the same beginning of every line " + "".join(rng.choice(list("abcdefghijklmnopqrstuvwxyz "), 66))) for i in range(size)]
        seen.clear()
        got = lines.dedup_lines(spark.createDataFrame(rows, "doc_id long, text string"))
        assert got.where("n_near > 0").count() == 0
        compared = seen["line-met"].where("a >= 0").count() + (seen["line-sharing"].count() ** 2 if "line-sharing" in seen else 0)
        made.append((sum(df.count() for df in seen.values()), compared))
    assert all(b[0] <= 2.1 * a[0] and b[1] <= 2 * a[1] + 50 for a, b in zip(made, made[1:])), made


def test_characters_are_counted_of_lines_that_met(spark, monkeypatch):
    """Counting takes longer than a line's keys, so the tables that keys are made for have none; and a line of blanks is none."""
    plans = {}
    keep = lines.materialize

    def watched(df, name):
        plans[name] = df._jdf.queryExecution().optimizedPlan().toString()
        return keep(df, name)

    monkeypatch.setattr(lines, "materialize", watched)
    rows = [(0, "one line of some words\n \t\r \n"), (1, "one line of sume words\n\u00a0"), (2, "\t \r"), (3, "two words and a line")]
    got = {r.doc_id: (r.n_lines, r.n_near) for r in lines.dedup_lines(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got == {0: (1, 0), 1: (2, 1), 2: (0, 0), 3: (1, 0)}
    assert "replace(" in plans["line-texts"] and not any("replace(" in plans[name] for name in ("line-heavy", "line-met", "line-needed"))


PLAIN = {"email": r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", "ip": r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", "card": r"[0-9]([\x20-]?[0-9])+", "phone": r"\+[0-9][\x20().0-9-]+[0-9]"}


def base_spans(t):
    out = []
    for k, (name, p) in enumerate(PLAIN.items()):
        for m in re.finditer(p, t or ""):
            digits = re.sub("[^0-9]", "", m.group())
            total = sum(sum(divmod(int(c) * (1 + i % 2), 10)) for i, c in enumerate(reversed(digits)))
            if name == "email" or name == "ip" and all(int(x) <= 255 for x in m.group().split(".")) or name == "card" and 14 <= len(digits) <= 19 and total % 10 == 0 or name == "phone" and 10 <= len(digits) <= 15:
                out.append((m.start(), k, m.end(), name))
    return sorted(out)


def test_pii(spark, docs, empty):
    odd = ["a@b.c+x@d.e a@b.cd@e.f", "1.2.3.4.5.6.7.8 999.1.2.3 0255.001.2.3", "+1 (234) 567-8901-- +1+1234567890", "9" * 20000, "a" * 20000 + "@", None, "", "4111 1111 1111 1111 4111-1111-1111-1112", "é@b.co 😀 x@y.zz. q@-.-", "a@b.c1.2.3.4", "\ue000 a@b.co \ue000\ue000 1.2.3.4 x@y.zz\ue000", "a@b.co", "$1 a@b.co \\1 $"]
    telling = [f"{text(700 + i, 8)} secretword someone@example.org {text(800 + i, 8)}" for i in range(6)]
    rows = [(i, t) for i, t in enumerate(odd + telling + [text(900 + i, 30) for i in range(200)])]
    got = {r.doc_id: r for r in pii.find_personal_data(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    for i, t in rows:
        spans = base_spans(t)
        assert got[i].base_sha256 == hashlib.sha256(",".join(f"{n}:{a}:{b}" for a, _, b, n in spans).encode()).hexdigest(), t
        assert all(f"{n}:{a}:{b}" in got[i].spans.split(",") for a, _, b, n in spans)
    for i, t in rows[len(odd) : len(odd) + 6]:
        at = t.index("secretword")
        assert f"term:{at}:{at + 10}" in got[i].spans
    assert sum(r.n_term for i, r in got.items() if i >= len(odd) + 6) == 0
    clean = {r.doc_id: r.text for r in pii.sanitise(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert "secretword" not in clean[len(odd)] and "[EMAIL]" in clean[len(odd)] and clean[5] is None
    assert pii.find_personal_data(empty).count() == 0


def test_pii_terms_anywhere_in_the_document(spark):
    """Far from the entity, behind numbers, of two letters, and in every copy; by brute force over whole documents."""
    far = lambda i: f"{text(1500 + i, 40)} Zq {text(1600 + i, 40)} 77 88 {text(1700 + i, 4)} hidden9word 12 34 +1 234 {i} mail İx@é who@example.org {text(1800 + i, 90)} hidden9word ZQ."
    rows = [(i, far(i)) for i in range(5)] + [(5, far(0)), (None, far(1))] + [(100 + i, text(1900 + i, 60) + (" lone@example.org" if i < 2 else "")) for i in range(150)] + [(400, None), (401, "Zq")]
    every = {}
    for n, (_, t) in enumerate(rows):
        spans = base_spans(t)
        tokens = [(m.start(), m.end(), m.group().lower()) for m in re.finditer(r"[^\W_]+", t or "")]
        every[n] = t, {t[a:b].lower() for a, _, b, _ in spans}, [x for x in tokens if all(x[1] <= a or x[0] >= b for a, _, b, _ in spans)], {x[2] for x in tokens}
    docs = lambda f: [n for n in every if f(*every[n])]
    want = {n: set() for n in every}
    for e in set().union(*[v[1] for v in every.values()]):
        holders = docs(lambda t, held, own, words, e=e: e in held)
        for term in {x[2] for n in holders for x in every[n][2]}:
            both = [n for n in holders if term in {x[2] for x in every[n][2]}]
            pmi = np.log2(len(rows) * len(both) / (len(docs(lambda t, held, own, words, term=term: term in words)) * len(holders)))
            if len({every[n][0] for n in both}) >= 3 and pmi >= 0.75 * np.log2(len(rows) / len(holders)):
                for n in both:
                    want[n] |= {(a, b) for a, b, x in every[n][2] if x == term}
    got = pii.find_personal_data(spark.createDataFrame(rows, "doc_id long, text string")).collect()
    said = lambda r: {(int(s.split(":")[1]), int(s.split(":")[2])) for s in r.spans.split(",") if s.startswith("term:")}
    assert sorted((str(r.doc_id), sorted(said(r))) for r in got) == sorted((str(rows[n][0]), sorted(w)) for n, w in want.items())
    clean = [r.text for r in pii.sanitise(spark.createDataFrame(rows, "doc_id long, text string")).collect() if r.text and "[EMAIL]" in r.text]
    assert len(clean) == 9 and sum("hidden9word" in t or "Zq" in t or "ZQ" in t for t in clean) == 0


def test_learning_is_bounded_and_loses_no_class(spark, monkeypatch):
    """One text repeated 30,000 times, one id on many texts; ids keep their bits beside null ones."""
    big = (1 << 60) + 1
    rows = [(7, tongue("de", 1), "de")] * 30_000 + [(1000 + i, tongue("en", i), "en") for i in range(300)] + [(None, tongue("en", 999), "en"), (big, tongue("de", 998), "de")]
    df = spark.createDataFrame(rows, "doc_id long, text string, lang string")
    seen = {}
    fit = language.LanguageModel.fit
    monkeypatch.setattr(language.LanguageModel, "fit", staticmethod(lambda x, lang: seen.update(n=len(lang), kinds=set(lang)) or fit(x, lang)))
    monkeypatch.setattr(language, "TRAIN_ROWS", 50)
    got = language.identify_languages(df).where(f"doc_id is null or doc_id = {big}").collect()
    assert seen == {"n": seen["n"], "kinds": {"de", "en"}} and seen["n"] <= 100
    assert {r.doc_id for r in got} == {None, big} and [r.held_out for r in got if r.doc_id is None] == [False]

    told = []
    learn = quality.QualityModel.fit
    monkeypatch.setattr(quality.QualityModel, "fit", staticmethod(lambda x, y: told.append(len(x)) or learn(x, y)))
    marks = spark.createDataFrame([(7, 1), (big, 0)] + [(1000 + i, i % 2) for i in range(300)], "doc_id long, quality int")
    many = df.unionByName(spark.createDataFrame([(1001, tongue("fr", i), "fr") for i in range(2000)], df.schema))
    model = quality.train(many, marks, most=60)
    assert told == [60]
    ids = [r.doc_id for r in quality.score_texts(df.where(f"doc_id is null or doc_id = {big}"), model).collect()]
    assert sorted(ids, key=str) == sorted([None, big], key=str)


TONGUES = {"en": "the of and to in that with", "de": "der die und das nicht für über", "fr": "le la les des être avec où", "es": "el los las una señor con más"}


def tongue(lang, seed):
    return " ".join(np.random.default_rng(seed).choice(TONGUES[lang].split(), 30))


def test_language(spark, empty):
    rows = [(i, tongue(lang, i), lang) for i, lang in enumerate(list(TONGUES) * 60)] + [(900, None, "en"), (901, "", None), (902, "123 !!", "de"), (903, tongue("fr", 5), None)]
    df = spark.createDataFrame(rows, "doc_id long, text string, lang string")
    got = {r.doc_id: r for r in language.identify_languages(df).collect()}
    assert len(got) == len(rows)
    assert all(got[i].held_out == (zlib.crc32(str(i).encode()) % 3 == 1) and 0 <= got[i].score <= 1 for i, _, _ in rows)
    held = [(i, lang) for i, _, lang in rows[:240] if got[i].held_out]
    assert np.mean([got[i].lang_pred == lang for i, lang in held]) > 0.98 and got[903].lang_pred == "fr"
    assert {got[i].lang_pred for i in (900, 901, 902)} == {"und"}
    assert language.identify_languages(empty).count() == 0
    unknown = language.identify_languages(spark.createDataFrame([(1, "some text", None)], "doc_id long, text string, lang string")).first()
    assert (unknown.lang_pred, unknown.score) == ("und", 0.0)


def test_quality(spark, empty):
    rows = [(i, text(i, 40) if i % 4 else " ".join(w.upper() + "!!" for w in text(i, 30).split())) for i in range(300)] + [(900, None), (901, "")]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    marks = spark.createDataFrame([(i, int(i % 4 > 0)) for i in range(300)] + [(None, 1), (7, None), (5, 0)], "doc_id long, quality int")
    got = {r.doc_id: r for r in quality.classify_quality(df, marks).collect()}
    held = [i for i in range(300) if got[i].held_out]
    assert np.mean([got[i].predicted == int(i % 4 > 0) for i in held]) > 0.97
    assert all(0 <= r.score <= 1 and r.predicted == int(r.score >= 0.5) for r in got.values()) and len(got) == 302
    assert {r.score for r in quality.classify_quality(df, marks.limit(0)).collect()} == {0.5}
    assert quality.classify_quality(empty, marks).count() == 0
