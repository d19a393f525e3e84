"""The corpus operators against brute force on small tables with nulls, empty and repeated rows and clashing columns."""

import hashlib
import random
import re
import zlib
from collections import Counter, defaultdict
from datetime import date

import numpy as np
import pytest
from pyspark.sql import functions as F

from linkrules.llm import licenses, mixing, neardup, packing, pii, quality, substrings, textkernel, toxicity, urlfilter, vectors

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, h string, part string"
WORD = re.compile(r"[^\x20\x09-\x0D]+")


def corpus(seed=1, n=60):
    draw = random.Random(seed)
    vocabulary = [f"w{draw.randrange(4000)}é" for _ in range(900)]
    passage = " ".join(draw.choices(vocabulary, k=60))
    texts = []
    for i in range(n):
        body = [" ".join(draw.choices(vocabulary, k=draw.randrange(1, 40))) for _ in range(draw.randrange(1, 6))]
        if i % 9 == 0:
            body.insert(0, passage)
        texts.append("\n".join(body))
    near = texts[3].split(" ")
    texts += [texts[2], texts[2], " ".join([*near[:-1], "changed"]), "", None, "  \n\t ", "one two", "one two", "   x\x0b y ", "a b c d e " * 30]
    rows = [(i, t, "en", ["a", "b", None][i % 3], len(t or ""), "x", "y") for i, t in enumerate(texts)]
    return [*rows, rows[2], (None, "a null id", "en", "a", 9, "x", "y")]


@pytest.fixture(scope="module")
def docs(spark):
    return spark.createDataFrame(corpus(), SCHEMA)


@pytest.fixture(scope="module")
def empty(spark):
    return spark.createDataFrame([], SCHEMA)


def words(text):
    return WORD.findall(text or "")


def test_word_hashes_do_not_depend_on_place():
    import pyarrow as pa

    texts = ["aa bb\ncc", None, "", "bb  é aa", "x" * 3000 + " aa"]
    data, offsets = textkernel.utf8(pa.array(texts))
    w = textkernel.words(data, offsets)
    got = [data[a:b].tobytes().decode() for a, b in zip(w.start, w.end, strict=True)]
    assert got == [x for t in texts for x in words(t)]
    by = defaultdict(set)
    for x, h in zip(got, w.hash.tolist(), strict=True):
        by[x].add(h)
    assert all(len(v) == 1 for v in by.values()) and len({next(iter(v)) for v in by.values()}) == len(by)
    h = np.arange(50, dtype=np.uint64) ** 3
    assert (textkernel.ngrams(h, 7)[3] == textkernel.ngrams(h[3:10], 7)[0]) and (textkernel.sliding(h, 5) == [h[i : i + 5].min() for i in range(46)]).all()


def test_quality(spark, docs, empty):
    verdicts, _ = quality.quality_rules(spark, docs, least=2)
    got = sorted(verdicts.select("doc_id", "n_words", "word_chars", "n_dup_lines", "n_repeat_words", "base_failed").collect(), key=repr)
    want = []
    for i, t, *_ in corpus():
        ws = words(t)
        seen = Counter(tuple(ws[k : k + 5]) for k in range(len(ws) - 4))
        covered = {p for k in range(len(ws) - 4) if seen[tuple(ws[k : k + 5])] > 1 for p in range(k, k + 5)}
        lines = [x for x in (t or "").split("\n") if words(x)]
        want.append((i, len(ws), sum(map(len, ws)), len(lines) - len(set(lines)), len(covered), len(ws) < 10 or 100 * len(covered) > 20 * len(ws)))
    assert got == sorted((type(got[0])(*w) for w in want), key=repr)
    kept = quality.apply(spark, docs)
    assert kept.columns == docs.columns and quality.apply(spark, empty).count() == 0


def shingles(text):
    ws = words("".join(c.lower() if "A" <= c <= "Z" else c for c in text or ""))
    return {tuple(ws[k : k + 5]) for k in range(len(ws) - 4)} if len(ws) >= 5 else ({tuple(ws)} if ws else set())


def brute_components(rows):
    sets = {i: shingles(t) for i, t, *_ in rows if i is not None}
    root = {i: i for i in sets}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    ids = sorted(sets)
    for a in ids:
        for b in ids:
            if a < b and sets[a] and sets[b] and 100 * len(sets[a] & sets[b]) >= 75 * len(sets[a] | sets[b]):
                x, y = find(a), find(b)
                root[max(x, y)] = min(x, y)
    return {i: (len(sets[i]), find(i)) for i in ids}


def test_near_duplicates(spark, docs, empty):
    got = neardup.components(spark, docs).collect()
    want = brute_components(corpus())
    assert len(got) == len(corpus())
    assert {r.doc_id: (r.n_shingles, r.component_id) for r in got if r.doc_id is not None} == want
    assert [r.kept for r in got if r.doc_id is None] == [True]
    assert neardup.components(spark, empty).count() == 0


def test_near_duplicates_stage_keeps_one_of_each_group(spark, docs):
    left = Counter(r.doc_id for r in neardup.apply(spark, docs).collect())
    want = {i for i, (_, c) in brute_components(corpus()).items() if i == c}
    assert left == Counter([*want, None])


def test_near_duplicates_of_short_texts(spark):
    """Every pair of small sets at the threshold meets: 3 of 4 and 6 of 8 shingles, and none just below."""
    rows = []
    for i in range(150):
        ws = [f"s{i}w{k}" for k in range(8 if i % 2 else 12)]
        rows += [(3 * i, " ".join(ws[:-1]), "", "", 1, "", ""), (3 * i + 1, " ".join(ws), "", "", 1, "", ""), (3 * i + 2, " ".join(ws[2:]), "", "", 1, "", "")]
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in neardup.components(spark, spark.createDataFrame(rows, SCHEMA)).collect()}
    assert got == brute_components(rows)


def test_near_duplicates_of_a_crowd(spark):
    """A group of copies with many edits, some of which link only through others, and a line that all texts share."""
    draw = random.Random(5)
    base = [f"b{k}" for k in range(60)]
    rows = []
    for i in range(160):
        ws = list(base)
        for k in draw.sample(range(60), i % 5):
            ws[k] = f"e{draw.randrange(10**6)}"
        rows.append((i, "the very common line of all texts here now " + " ".join(ws), "en", "a", 1, "", ""))
    for i in range(160, 260):
        rows.append((i, "the very common line of all texts here now " + " ".join(f"u{draw.randrange(10**6)}" for _ in range(draw.randrange(3, 9))), "en", "a", 1, "", ""))
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in neardup.components(spark, spark.createDataFrame(rows, SCHEMA)).collect()}
    assert got == brute_components(rows)


def test_substrings(spark, docs, empty):
    got = Counter((r.doc_id, r.n_words, r.n_removed, r.kept_sha256) for r in substrings.deduplicate(spark, docs, text=True).collect())
    rows = corpus()
    all_words = [words(t) for _, t, *_ in rows]
    seen = Counter(tuple(ws[k : k + 35]) for ws in all_words for k in range(len(ws) - 34))
    want = Counter()
    for (i, *_), ws in zip(rows, all_words, strict=True):
        gone = {p for k in range(len(ws) - 34) if seen[tuple(ws[k : k + 35])] > 1 for p in range(k, k + 35)}
        kept = " ".join(w for p, w in enumerate(ws) if p not in gone)
        want[i, len(ws), len(gone), hashlib.sha256(kept.encode()).hexdigest()] += 1
    assert got == want
    assert substrings.deduplicate(spark, empty).count() == 0


def test_substrings_of_a_second_batch(spark):
    rows = corpus()
    one, two = rows[::2], rows[1::2]
    index = substrings.FingerprintIndex(spark, substrings.Scratch(spark, "index"))
    substrings.deduplicate(spark, spark.createDataFrame(one, SCHEMA), index=index).collect()
    got = Counter((r.doc_id, r.n_words, r.n_removed, r.kept_sha256) for r in substrings.deduplicate(spark, spark.createDataFrame(two, SCHEMA), index=index).collect())
    seen = Counter(tuple(ws[k : k + 35]) for ws in (words(t) for _, t, *_ in rows) for k in range(len(ws) - 34))
    want = Counter()
    for i, t, *_ in two:
        ws = words(t)
        gone = {p for k in range(len(ws) - 34) if seen[tuple(ws[k : k + 35])] > 1 for p in range(k, k + 35)}
        want[i, len(ws), len(gone), hashlib.sha256(" ".join(w for p, w in enumerate(ws) if p not in gone).encode()).hexdigest()] += 1
    assert got == want and len(index.runs) == 1


def test_packing(spark, docs, empty):
    from tokenizers import Tokenizer

    tokenizer = Tokenizer.from_file(packing.tokenizer_path())
    got = packing.pack(spark, docs, capacity=64).collect()
    want = Counter()
    for i, t, *_ in corpus():
        ids = np.array([*tokenizer.encode(t or "", add_special_tokens=False).ids, 2], "<u4")
        a, p = 0, 0
        while a < len(ids):
            size = (len(ids) % 64 or 64) if p == 0 else 64
            want[i, p, a, size, zlib.crc32(ids[a : a + size].tobytes())] += 1
            a, p = a + size, p + 1
    assert Counter((r.doc_id, r.piece, r.start, r.length, r.ids_crc32) for r in got) == want
    held = defaultdict(list)
    for r in got:
        held[r.sequence_id].append((r.offset, r.length))
    for spans in held.values():
        at = 0
        for offset, length in sorted(spans):
            assert offset == at
            at += length
        assert at <= 64
    total = sum(r.length for r in got)
    assert len(held) <= 1.15 * -(-total // 64) + 1
    assert packing.pack(spark, empty).count() == 0


HISTOGRAMS = {
    "uniform": lambda d: d.integers(1, 1024, 40_000),
    "lognormal": lambda d: np.clip(d.lognormal(5.5, 1.0, 40_000).astype(int), 1, 1023),
    "middle": lambda d: d.integers(300, 701, 40_000),
    "few": lambda d: np.concatenate([d.integers(300, 701, 500), d.integers(1, 100, 300)]),
    "three": lambda d: np.repeat([342, 400, 513], [500, 300, 200]),
}


@pytest.mark.parametrize("name", HISTOGRAMS)
def test_configuration_program(name):
    lengths, count = np.unique(HISTOGRAMS[name](np.random.default_rng(1)), return_counts=True)
    done = packing.plan({int(a): int(b) for a, b in zip(lengths, count, strict=True)})
    best_fit = sum(n for _, n in packing.best_fit(lengths.astype(np.int64), count.astype(np.int64), 1024))
    assert done.bound <= done.total and done.value <= 1.02 * done.bound
    assert done.from_program > done.total / 2 and done.total <= best_fit
    held = Counter()
    for config, n in done.sequences:
        assert sum(length * c for length, c in config.items()) <= 1024
        for length, c in config.items():
            held[length] += n * c
    assert held == {int(a): int(b) for a, b in zip(lengths, count, strict=True)}
    ranges, widths = packing.slots(done.sequences)
    assert len(ranges) <= 3 * len({r[0] for r in ranges}) + 2 * sum(len(c) for c, _ in done.sequences) and len(widths) == len(lengths)


def test_program_without_pieces():
    assert packing.plan({}).total == 0 and packing.plan({1024: 3}).sequences == [({1024: 1}, 3)] and packing.plan({5: 1}).total == 1


def test_mixing(spark, docs, empty):
    got = mixing.taken(spark, docs).collect()
    again = mixing.taken(spark, docs.repartition(5)).collect()
    assert Counter(map(tuple, got)) == Counter(map(tuple, again)) and len(got) == len(corpus())
    assert all(r.taken <= 2 * r["size"] for r in got)
    size, target = Counter(), {}
    for (i, t, _, s, *_), _r in zip(corpus(), corpus(), strict=True):
        size[s] += len(words(t))
    caps = {s: 2 * n for s, n in size.items()}
    order = sorted((s for s in size if s is not None)) + [None]
    weight = {s: (3, 1, 2)[k % 3] for k, s in enumerate(order)}
    left, open_ = 1.5 * sum(size.values()), set(order)
    while open_:
        level = left / sum(weight[s] for s in open_)
        full = {s for s in open_ if weight[s] * level > caps[s]}
        if not full:
            target |= {s: weight[s] * level for s in open_}
            break
        target |= {s: caps[s] for s in full}
        left -= sum(caps[s] for s in full)
        open_ -= full
    assert {round(r.target, 6) for r in got} == {round(x, 6) for x in target.values()}
    # each source's total comes from the shards' draws: a few blocks about its target, and the part of its last block
    taken = Counter()
    for (_i, _t, _, s, *_), r in zip(sorted(corpus(), key=lambda x: (x[0] is None, x[0] or 0)), sorted(got, key=lambda r: (r.doc_id is None, r.doc_id or 0)), strict=True):
        taken[s] += r.taken
    assert all(abs(taken[s] - target[s]) <= 8 * mixing.BLOCK for s in order), (taken, target)
    assert mixing.taken(spark, empty).count() == 0
    assert mixing.apply(spark, docs).columns == docs.columns


def test_mixing_reads_what_the_shards_draw(spark, empty):
    plan = spark.createDataFrame([("a", 9000, 13000.5), ("b", 4000, 8000.0), (None, 700, 333.3), ("z", 0, 0.0)], "source string, source_size long, target double")
    scratch = mixing.Scratch(spark, "draws")
    shares, extras = mixing.draws(plan, 32, 7, 16, scratch)
    extra = Counter((r.s, r.shard) for r in extras.collect())
    whole = {r.s: (r.whole, r.n) for r in shares.collect()}
    got = Counter((r.s, r.shard) for r in mixing.slots(plan, 32, 7, 16, scratch).collect())
    assert len({sum(n for (s, h), n in extra.items() if h == shard) for shard in range(16)}) == 1  # every shard fills as many slots
    for s, (w, n) in whole.items():
        want = {h: w + extra[s, h] for h in range(16)}
        total = sum(got[s, h] for h in range(16))
        assert total == min(sum(want.values()), 2 * n) and (total < sum(want.values()) or all(got[s, h] == want[h] for h in want))
    used = Counter((r.s, r.block) for r in mixing.slots(plan, 32, 7, 16, scratch).collect())
    assert max(used.values()) <= 2 and "z" not in whole


def test_permutation(spark):
    for n in (1, 2, 7, 100, 1000):
        rows = spark.range(n).select(mixing.permuted(F.col("id"), F.lit(n).cast("long"), F.lit(5)).alias("x")).collect()
        assert sorted(r.x for r in rows) == list(range(n))


PERSONAL = ["4111 1111 1111 1111", "4316522678525456", "9807915762804490", "1999-02-28", "1999-02-30", "28.2.1999", "+1 (974) 555-3436", "192.168.1.20", "300.1.1.1", "219-09-9999", "000-12-3456", "GB82 WEST 1234 5698 7654 32", "jo.smith7@mail.example.com", "plain words 12"]


def luhn(s):
    d = [int(c) for c in re.sub(r"\D", "", s)][::-1]
    return (sum(d[0::2]) + sum(sum(divmod(2 * x, 10)) for x in d[1::2])) % 10 == 0


def test_pii(spark, docs):
    rows = [(i, f"see {v}, and {v}.", "k") for i, v in enumerate(PERSONAL)] + [(99, None, "k")]
    out = {r.doc_id: r for r in pii.pseudonymise(spark.createDataFrame(rows, "doc_id long, text string, values string"), "key", found="n").collect()}
    new = {}
    for i, v in enumerate(PERSONAL):
        a, b = re.fullmatch(r"see (.*), and (.*)\.", out[i].text).groups()
        assert a == b and len(a) == len(v) or v in ("28.2.1999", "192.168.1.20")
        new[v] = a
    for same in ("9807915762804490", "1999-02-30", "300.1.1.1", "000-12-3456", "plain words 12"):
        assert new[same] == same
    for v in set(PERSONAL) - {"9807915762804490", "1999-02-30", "300.1.1.1", "000-12-3456", "plain words 12"}:
        assert new[v] != v and out[PERSONAL.index(v)].n == 2
    assert luhn(new["4111 1111 1111 1111"]) and new["4111 1111 1111 1111"][4] == " " and luhn(new["4316522678525456"])
    date.fromisoformat(new["1999-02-28"])
    assert all(int(x) < 256 for x in new["192.168.1.20"].split("."))
    moved = re.sub(" ", "", new["GB82 WEST 1234 5698 7654 32"])
    assert int("".join(str(int(c, 36)) for c in moved[4:] + moved[:4])) % 97 == 1
    assert out[99].text is None and out[99].n == 0
    assert pii.apply(docs, "k").columns == docs.columns


def test_pii_spellings_and_neighbours(spark):
    same = [["+1 974 555 3436", "+19745553436", "(974) 555-3436", "974-555-3436"], ["4111 1111 1111 1111", "4111111111111111", "4111-1111-1111-1111"], ["2021-03-04", "04.03.2021"]]
    beside = ["4111 1111 1111 1111 12/27", "4111 1111 1111 1111 123", "12 4111 1111 1111 1111", "BE68 5390 0754 7034 EUR", "2021-03-04T10:00:00Z"]
    rows = [x for group in same for x in group] + beside
    table = spark.createDataFrame([(i, f"a {x} b") for i, x in enumerate(rows)], "doc_id long, text string")
    out = pii.pseudonymise(table, "a key of 5ecrets", found="n")
    assert "5ecrets" not in out._jdf.queryExecution().toString()
    got = {rows[r.doc_id]: r.text[2:-2] for r in out.collect() if r.n == 1}
    assert set(got) == set(rows)
    digits = lambda s: re.sub(r"\D", "", s)
    assert len({digits(got[x])[-10:] for x in same[0]}) == 1 and len({digits(got[x]) for x in same[1]}) == 1
    assert got["2021-03-04"] == ".".join(got["04.03.2021"].split(".")[::-1]).replace(".", "-")
    card = got["4111 1111 1111 1111"]
    assert got[beside[0]] == card + " 12/27" and got[beside[1]] == card + " 123" and got[beside[2]] == "12 " + card
    assert got[beside[3]].endswith(" EUR") and got[beside[4]] == got["2021-03-04"] + "T10:00:00Z"
    with pytest.raises(ValueError):
        pii.pseudonymise(table, "")
    assert pii.apply(table.limit(0), "k").count() == 0


def test_feistel_inverts(spark):
    rows = spark.createDataFrame([("12345678",), ("a1",), ("Zz9-x",), ("",)], "s string").withColumn("e", pii.feistel_text(F.col("s"), F.lit("k"), "t"))
    assert [r.b for r in rows.select(pii.feistel_text(F.col("e"), F.lit("k"), "t", inverse=True).alias("b")).collect()] == ["12345678", "a1", "Zz9-x", ""]
    numbers = spark.range(60).select("id", pii.feistel_number(F.col("id"), 6, 10, F.lit("k"), "t").alias("e")).select("id", "e", pii.feistel_number(F.col("e"), 6, 10, F.lit("k"), "t", inverse=True).alias("b")).collect()
    assert sorted(r.e for r in numbers) == list(range(60)) and all(r.id == r.b for r in numbers)


def test_toxicity(spark, docs, empty):
    draw = random.Random(3)
    rows, labels = [], []
    for i in range(600):
        ws = [f"v{draw.randrange(300)}" for _ in range(40)]
        bad = i % 6 == 0
        if bad:
            ws[3:3] = draw.sample(["awful", "nasty", "vile", "rotten", "foul"], draw.randrange(1, 4))
        rows.append((i, " ".join(ws)))
        labels.append((i, int(bad)))
    table = spark.createDataFrame(rows, "doc_id long, text string")
    model = toxicity.fit(table, spark.createDataFrame(labels, "doc_id long, toxic int"), most=300)
    assert (np.diff(model.thresholds) >= 0).all()
    held = {r.doc_id for r in toxicity.sample(table, spark.createDataFrame(labels, "doc_id long, toxic int"), 300).collect()}
    got = {r.doc_id: r for r in toxicity.predict(table, model).collect()}
    wrong = sum(got[i].toxic != bool(t) for i, t in labels if i not in held)
    assert wrong <= 6 and toxicity.predict(docs, model).count() == len(corpus())
    assert toxicity.predict(empty, toxicity.fit(empty, spark.createDataFrame([], "doc_id long, toxic int"))).count() == 0


def test_vectors(spark):
    draw = np.random.default_rng(1)
    x = draw.normal(size=(400, 16)).astype("float32")
    x[100:180] = x[100]
    rows = [(i, v.tolist()) for i, v in enumerate(x)] + [(900, None), (901, [0.0] * 16), (902, [float("nan")] * 16), (903, [1.0]), (904, [None] * 16)]
    table = spark.createDataFrame(rows, "vec_id long, embedding array<float>")
    got = defaultdict(list)
    for r in vectors.search(spark, table, table.where("vec_id % 20 = 0"), k=10).orderBy("query_id", "rank").collect():
        got[r.query_id].append((r.vec_id, r.score))
    hits = 0
    for q in range(0, 400, 20):
        s = x.astype(float) @ x[q].astype(float)
        best = [i for i in np.lexsort((np.arange(400), -np.round(s, 9))) if i != q][:10]
        hits += len(set(best) & {v for v, _ in got[q]})
        assert all(abs(s[v] - z) < 1e-9 for v, z in got[q]) and len(got[q]) == 10
    assert hits >= 0.9 * 200
    assert vectors.search(spark, table.limit(0), table.limit(0)).count() == 0


def recall_of(spark, x, k=20):
    """The share of the k truly nearest, by id with ties to the lesser one, that search() finds for every 20th row."""
    table = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(x)], "vec_id long, embedding array<float>")
    got = defaultdict(set)
    for r in vectors.search(spark, table, table.where("vec_id % 20 = 0"), k=k).collect():
        got[r.query_id].add(r.vec_id)
    hits = 0
    for q in range(0, len(x), 20):
        s = vectors.inner(x[q].astype(float), x.astype(float))
        hits += len(got[q] & set([i for i in np.lexsort((np.arange(len(x)), -s)) if i != q][:k]))
    return hits / (k * len(range(0, len(x), 20)))


def test_vectors_in_dense_groups(spark):
    """Near copies that the codes cannot tell apart, one direction only, and many exact copies: all nearest are found."""
    draw = np.random.default_rng(2)
    near = np.concatenate([np.repeat(draw.normal(size=(3, 16)), 500, axis=0) + 1e-4 * draw.normal(size=(1500, 16)), draw.normal(size=(500, 16))]).astype("float32")
    narrow = (1 + 0.001 * draw.normal(size=(1500, 16))).astype("float32")
    copies = np.repeat(draw.normal(size=(5, 16)), 400, axis=0).astype("float32")[draw.permutation(2000)]
    assert recall_of(spark, near) >= 0.9 and recall_of(spark, narrow) >= 0.9 and recall_of(spark, copies) == 1


@pytest.mark.parametrize("n", [5, 16, 21])
def test_vectors_of_small_tables(spark, n):
    x = np.random.default_rng(n).normal(size=(n, 8))
    table = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(x)], "vec_id long, embedding array<double>")
    got = Counter(r.query_id for r in vectors.search(spark, table, table).collect())
    assert got == {i: min(20, n - 1) for i in range(n)}


def test_licenses(spark, empty):
    files = [(1, "r/LICENSE", "Released under the MIT License."), (2, "r/a/x.py", "code"), (3, "r/a/b/y.py", "# Licensed under the Apache License, Version 2.0.\n" + "x = 1\n" * 40), (4, "r/a/COPYING", "This work is licensed under the GNU General Public License, version 3."), (5, "r/a/b/z.py", "none"), (6, "q/x", "none"), (7, None, None), (8, None, "Released under the MIT License."), (9, "r/x.py", ""), (9, "r/x.py", "")]
    got = sorted(((r.doc_id, r.license, r.how) for r in licenses.scan(spark, spark.createDataFrame(files, "doc_id long, path string, text string").withColumn("license", F.lit("clash"))).collect()), key=repr)
    want = [(1, "MIT", "file"), (2, "GPL-3.0", "inherited"), (3, "Apache-2.0", "header"), (4, "GPL-3.0", "file"), (5, "GPL-3.0", "inherited"), (6, None, "none"), (7, None, "none"), (8, "MIT", "file"), (9, "MIT", "inherited"), (9, "MIT", "inherited")]
    assert got == sorted(want, key=repr)
    assert licenses.scan(spark, empty.withColumn("path", F.lit(None).cast("string"))).count() == 0


def test_license_cosines(spark):
    """The cosines against a direct computation over the same templates."""
    import math

    idf, vectors = licenses.template_vectors()
    known, needs = defaultdict(dict), Counter()
    for k, name, term, weight, needed in vectors:
        known[k, name][term] = (weight, needed)
        needs[k] += needed
    top = math.log(1 + len(needs)) + 1
    texts = ["released under the mit license", "licensed under the apache license version 2 0", "all rights reserved", "licensed under the gnu general public license version 3", "nothing about that"]
    got = {r.pid: (r.license, r.cosine) for r in licenses.best_license(spark, spark.createDataFrame(list(enumerate(texts)), "pid long, passage string"), licenses.Scratch(spark, "cosines")).collect()}
    for i, text in enumerate(texts):
        w = {t: n * idf.get(t, top) for t, n in Counter(text.split()).items()}
        norm = math.sqrt(sum(x * x for x in w.values()))
        scored = [(-round(sum(x * terms[t][0] for t, x in w.items() if t in terms) / norm, 9), name) for (k, name), terms in known.items() if sum(terms[t][1] for t in w if t in terms) == needs[k]]
        best = min((x for x in scored if x[0] < 0), default=None)
        if best and -best[0] >= licenses.LEAST:
            assert got[i] == (best[1], pytest.approx(-best[0], abs=1e-8))


NOTICES = {
    "All rights reserved.": "proprietary",
    "some words\n\nAll rights reserved.\n\nother words here": "proprietary",
    "# SPDX-License-Identifier: MIT\nimport os": "MIT",
    "// SPDX-License-Identifier: Apache-2.0\nint x;": "Apache-2.0",
    "BSD 3-Clause License\n\nCopyright (c) 2020, A\nAll rights reserved.": "BSD-3-Clause",
    "Mozilla Public License Version 2.0": "MPL-2.0",
    "# This program is free software: you can redistribute it and/or modify\n# it under the terms of the GNU General Public License as published by\n# the Free Software Foundation, either version 3 of the License, or\n# (at your option) any later version.\n\nx = 1\ny = f(x)": "GPL-3.0",
    "# SPDX-License-Identifier: AGPL-3.0\nx": None,
    "All rights reserved.\n\nReleased under the MIT License.": "MIT",
    "MIT License\n\nCopyright (c) 2020 A\n\n" + licenses._MIT.replace("to deal", "to\ndeal") + "\n\n" + licenses._MIT_END: "MIT",
    "Copyright A.\n\n" + licenses._BSD.replace("must", "\nmust") + "\n\n" + licenses._BSD_NAMES + "\n\n" + licenses._BSD_END: "BSD-3-Clause",
    "Copyright A. All rights reserved.\n\n" + licenses._BSD.replace("must", "\nmust") + "\n\n" + licenses._BSD_END: "BSD-2-Clause",
    "a driving license is needed to rent a car": None,
}


def test_license_notices(spark):
    files = [(i, f"d{i}/x.py", t) for i, t in enumerate(NOTICES)]
    got = {r.doc_id: r.license for r in licenses.scan(spark, spark.createDataFrame(files, "doc_id long, path string, text string")).collect()}
    assert [got[i] for i in range(len(NOTICES))] == list(NOTICES.values())


def test_url_filter(spark):
    html = '<link rel="canonical" href="https://good.example.org/x">'
    rows = [
        (1, "http://A.Example.com/en/1?x", ""), (2, "http://example.com/en/7a", ""), (3, "ftp://sub.example.net/de/81", ""), (4, "no scheme", ""), (5, None, None),
        (6, "http://alias.test/p", '<LINK href="//other.com/en/3" rel=canonical>'), (7, "http://third.test/q", '<meta http-equiv="refresh" content="0; url=http://alias.test/p">'),
        (8, "http://free.test/", html), (9, "http://mixed.test/", '<link rel="canonical" href="http://bad.com/en/">'), (10, "http://example.com/en/70", '<link rel="canonical" href="http://mixed.test/">'),
    ]
    got = {r.page_id: (r.host, r.path, r.rule, r.verdict) for r in urlfilter.judge(spark, spark.createDataFrame(rows, "page_id long, url string, html string"), urlfilter.rule_table(spark)).collect()}
    assert got[1] == ("a.example.com", "/en/1", "com/en/", "block") and got[2][2:] == ("example.com/en/7", "allow")
    assert got[3][2:] == ("example.net/de/8", "block") and got[4] == got[5] == ("", "", None, "allow")
    assert got[6][2:] == (None, "block") and got[7][2:] == (None, "block") and got[8][2:] == (None, "allow")
    assert got[9][2:] == (None, "allow") and got[10][2:] == ("example.com/en/7", "allow")  # an explicit allow goes before a block


def test_url_filter_has_the_contracts_rules(spark):
    """Every rule's word, host and path as the contract lists them, and a url that each of them alone decides."""
    want = {"com/en/": "block", "example.com/en/7": "allow", "net/de/": "allow", "example.net/de/8": "block", "org/es/": "block"}
    assert {h + p: v for v, h, p in urlfilter.RULES} == want and len(urlfilter.RULES) == 5
    for h, p in [(h, p) for _, h, p in urlfilter.RULES]:
        assert f"('{want[h + p]}', '{h}', '{p}')" in urlfilter.ORACLE
    urls = [(n, f"http://a.{rule}x", "") for n, rule in enumerate(want)]
    got = urlfilter.judge(spark, spark.createDataFrame(urls, "page_id long, url string, html string"), urlfilter.rule_table(spark))
    assert {r.rule: r.verdict for r in got.collect()} == want


def test_url_aliases_by_form(spark, empty):
    rows = [(1, "http://www.shop.test/p/7.html?utm_source=x", ""), (2, "https://m.shop.test/p/7/", ""), (3, "http://shop.test/p/7?page=2", ""), (4, "http://blog.shop.test/p/7", ""), (4, "http://blog.shop.test/p/7", "")]
    rules = [("block", "m.shop.test", "/p/")]
    table = spark.createDataFrame(rows, "page_id long, url string, html string").withColumn("rule", F.lit("clash")).withColumn("host", F.lit("clash"))
    got = sorted((r.page_id, r.rule, r.verdict) for r in urlfilter.judge(spark, table, urlfilter.rule_table(spark, rules)).na.fill("", ["rule"]).collect())
    assert got == [(1, "", "block"), (2, "m.shop.test/p/", "block"), (3, "", "allow"), (4, "", "allow"), (4, "", "allow")]
    plain = {r.page_id: r.verdict for r in urlfilter.judge(spark, table, urlfilter.rule_table(spark, rules), forms=False).collect()}
    assert plain[1] == "allow"
    none = spark.createDataFrame([], "page_id long, url string, html string")
    assert urlfilter.judge(spark, none, urlfilter.rule_table(spark)).count() == 0


def test_frequent_lines_count_documents(spark, empty):
    """Lines in more than three documents of a host go but for their home, exact copies counted one by one."""
    rows = [(i, f"common line 12\nown words of document {chr(97 + i) * 3} and a few more of them to keep it", "", "big" if i < 8 else "small", 1, "", "") for i in range(11)]
    rows += [(20 + i, "a page of which there are five exact copies in this host and nothing else at all", "", "big", 1, "", "") for i in range(5)]
    verdicts, removed = quality.quality_rules(spark, spark.createDataFrame(rows, SCHEMA), least=3)
    got = {r.doc_id: (r.n_removed_words, r.kept) for r in verdicts.collect()}
    assert got[0] == (0, True) and all(got[i] == (3, True) for i in range(1, 8)) and all(got[i] == (0, True) for i in range(8, 11))
    assert got[20] == (0, True) and all(got[20 + i] == (17, False) for i in range(1, 5))
    assert quality.quality_rules(spark, empty)[0].count() == 0


def test_grades_follow_severity(spark):
    draw = random.Random(4)
    rows, labels = [], []
    for i in range(400):
        ws = [f"v{draw.randrange(300)}" for _ in range(30)]
        n = i % 4
        ws[3:3] = draw.sample(["awful", "nasty", "vile", "rotten", "foul", "grim"], 2 * n)
        rows.append((i, " ".join(ws)))
        labels.append((i, int(n > 0)))
    table = spark.createDataFrame(rows, "doc_id long, text string")
    model = toxicity.fit(table, spark.createDataFrame(labels, "doc_id long, toxic int"))
    got = {r.doc_id: r.expected_severity for r in toxicity.predict(table, model).collect()}
    means = [sum(got[i] for i in range(400) if i % 4 == n) / 100 for n in range(4)]
    assert means == sorted(means) and means[3] > means[1] + 0.5


def test_very_long_text(spark):
    """One text of a megabyte beside short ones, through every operator that reads texts."""
    long = " ".join(f"w{i % 5000}x{i // 5000}" for i in range(130_000))
    rows = [(1, long, "en", "a", len(long), "", ""), (2, "short words here and some more of them for the rules to keep", "en", "a", 60, "", ""), (3, long, "en", "b", len(long), "", "")]
    table = spark.createDataFrame(rows, SCHEMA)
    assert {r.doc_id: r.component_id for r in neardup.components(spark, table).collect()} == {1: 1, 2: 2, 3: 1}
    assert {r.doc_id: r.n_removed for r in substrings.deduplicate(spark, table).collect()} == {1: 130_000, 2: 0, 3: 130_000}
    assert {r.doc_id: r.n_words for r in quality.quality_rules(spark, table)[0].collect()} == {1: 130_000, 2: 13, 3: 130_000}
    assert sum(r["size"] for r in mixing.taken(spark, table).collect()) == 260_013
    assert pii.pseudonymise(table, "k", found="n").where("doc_id = 1").first().text == long
    packed = packing.pack(spark, table.where("doc_id < 3")).groupBy("doc_id").agg(F.sum("length").alias("n")).collect()
    assert {r.doc_id for r in packed} == {1, 2} and max(r.n for r in packed) > 130_000


def test_substrings_in_three_batches(spark):
    rows = corpus(seed=6)
    index = substrings.FingerprintIndex(spark, substrings.Scratch(spark, "index"))
    for b in range(3):
        batch, before = rows[b::3], [x for k in range(b + 1) for x in rows[k::3]]
        got = Counter((r.doc_id, r.n_removed) for r in substrings.deduplicate(spark, spark.createDataFrame(batch, SCHEMA), index=index).collect())
        seen = Counter(tuple(ws[k : k + 35]) for ws in (words(t) for _, t, *_ in before) for k in range(len(ws) - 34))
        want = Counter()
        for i, t, *_ in batch:
            ws = words(t)
            want[i, len({p for k in range(len(ws) - 34) if seen[tuple(ws[k : k + 35])] > 1 for p in range(k, k + 35)})] += 1
        assert got == want and len(index.runs) == 1


def test_pipeline_stage_by_stage(spark, tmp_path):
    """Every stage on all that the one before it kept, and the last one's pieces against the tokens of its input."""
    import corpus_pipeline
    from tokenizers import Tokenizer

    docs = spark.createDataFrame([r[:5] for r in corpus(seed=9)], "doc_id long, text string, lang string, source string, n_chars long")
    columns = docs.columns
    for n, (name, stage) in enumerate(corpus_pipeline.STAGES[:-1]):
        before = docs.collect()
        made = stage(spark, docs, None)
        assert made.columns == columns
        made.write.parquet(f"{tmp_path}/{n}")
        docs = spark.read.parquet(f"{tmp_path}/{n}")
        after = docs.collect()
        ids = {r.doc_id for r in before}
        assert {r.doc_id for r in after} <= ids and all(r.n_chars == len(r.text or "") for r in after if r.n_chars is not None and name != "minmax_neardup")
        if name == "quality_rules":
            want = {r.doc_id for r in quality.quality_rules(spark, spark.createDataFrame(before, docs.schema))[0].where("kept").collect()}
            assert {r.doc_id for r in after} == want
        if name == "minmax_neardup":
            best = brute_components([(r.doc_id, r.text) for r in before])
            assert {r.doc_id for r in after if r.doc_id is not None} == {i for i, (_, c) in best.items() if i == c}
        if name == "format_preserving_pii":
            assert len(after) == len(before)
        if name == "source_mixing":
            had = {r.doc_id: len(words(r.text)) for r in before}
            took = Counter()
            for r in after:
                took[r.doc_id] += len(words(r.text))
            assert all(took[i] <= 2 * n for i, n in had.items())
    tokenizer = Tokenizer.from_file(packing.tokenizer_path())
    want = Counter(len(tokenizer.encode(r.text or "", add_special_tokens=False).ids) + 1 for r in docs.collect())
    got = Counter(r.n for r in corpus_pipeline.STAGES[-1][1](spark, docs, None).groupBy("doc_id").agg(F.sum("length").alias("n")).collect())
    assert sum(k * v for k, v in got.items()) == sum(k * v for k, v in want.items())
