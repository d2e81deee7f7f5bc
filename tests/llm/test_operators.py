"""Operators on small fixtures: brute force, exact round trips, held-out accuracy and odd rows."""

import hashlib
import random
import re
import struct
import zlib
from itertools import combinations, product

import numpy as np
from stopseq import _tokenizer_assets
import pytest
from pyspark.sql import functions as F

from stopseq.llm.common import Scratch
from stopseq.llm import bpe, embedding_dedup, html_extract, line_dedup, near_dedup, packing, quality_classifier, quality_rules, secret_scan, warc

DOCS = "doc_id long, text string, lang string, source string, n_chars long"
SF = "/root/testdata/sf0.001"


def docs(spark, rows):
    full = [(i, t, "en", s, len(t or "")) for i, t, s in rows]
    return spark.createDataFrame(full, DOCS).withColumn("kept", F.lit(1)).withColumn("n_words", F.lit("x"))


ODD = [(1, None, "a"), (2, "", "a"), (3, " \n\t ", None), (None, "one two three", "b"), (4, "word " * 3000, "b"), (4, "word " * 3000, "b"), (5, "é ü 日本 😀 <|endoftext|> x", "c")]


def test_near_dedup_brute_force(spark):
    r = random.Random(7)
    base = [[f"w{r.randrange(400)}" for _ in range(60)] for _ in range(6)]
    rows = []
    for i in range(120):
        words = list(r.choice(base))
        for _ in range(r.choice((0, 0, 1, 1, 2, 3))):
            words[r.randrange(60)] = f"n{r.randrange(9)}"
        rows.append((i, " ".join(words).upper() if i % 7 == 0 else "  ".join(words), "s"))
    rows += [(900, None, "s"), (901, "", "s"), (902, "a b", "s"), (903, "A  b", "s"), (904, "a b c", "s")]
    got = {x["doc_id"]: x for x in near_dedup.classify(docs(spark, rows)).collect()}

    def shingles(t):
        w = (t or "").lower().split()
        return {tuple(w[i:i + 5]) for i in range(len(w) - 4)} if len(w) >= 5 else {tuple(w)} if w else set()

    sets = {i: shingles(t) for i, t, _ in rows}
    root = {i: i for i in sets}

    def find(x):
        return x if root[x] == x else find(root[x])

    for a, b in combinations(sorted(sets), 2):
        x, y = sets[a], sets[b]
        if x and y and 100 * len(x & y) >= 85 * len(x | y):
            p, q = sorted((find(a), find(b)))
            root[q] = p
    for i in sets:
        assert (got[i]["component_id"], got[i]["n_shingles"], got[i]["kept"]) == (find(i), len(sets[i]), find(i) == i)


def test_stage_links_from_080(spark):
    """54 of 66 shingles (0.818) are linked in the pipeline's stage, 53 of 67 (0.791) are not; op4 links neither."""
    words = lambda tag, changed: " ".join([f"{tag}{k}" for k in range(64 - changed)] + [f"{tag}new{k}" for k in range(changed)])
    d = docs(spark, [(1, words("a", 0), "s"), (2, words("a", 6), "s"), (3, words("b", 0), "s"), (4, words("b", 7), "s")])
    assert sorted(r["doc_id"] for r in near_dedup.keep_one(spark, d, SF).collect()) == [1, 3, 4]
    assert sorted(r["doc_id"] for r in near_dedup.classify(d).where("kept").collect()) == [1, 2, 3, 4]


def test_stage_keeps_one_row_of_each_group(spark):
    """Repeated and missing ids leave no copies; the smallest id stays, and rows without words stay alone."""
    text = lambda tag: " ".join(f"{tag}{k}" for k in range(30))
    rows = [(9, text("a"), "s"), (2, text("a"), "s"), (2, text("a"), "s"), (None, text("a"), "s"), (2, text("b"), "s"), (None, text("c"), "s"), (None, text("c"), "s"), (None, text("d"), "s"), (5, "", "s"), (6, None, "s")]
    got = [(r["doc_id"], r["text"]) for r in near_dedup.keep_one(spark, docs(spark, rows), SF).collect()]
    assert sorted(got, key=repr) == sorted([(2, text("a")), (2, text("b")), (None, text("c")), (None, text("d")), (5, ""), (6, None)], key=repr)


def test_block_rows_of_a_mixed_bucket(spark):
    """One foreign member in a bucket of thousands visits its blocks; the members stay once each, and every pair across components meets once."""
    n = 5000
    scratch = near_dedup.Scratch(spark, "t")
    sigs = spark.range(n + 3).select(F.col("id").alias("cls"), F.lit(50).cast("long").alias("size"))
    one = spark.range(n + 1).select(F.lit(7).cast("long").alias("bucket"), F.lit(0).alias("band"), F.col("id").alias("cls"), F.when(F.col("id") < n, 0).otherwise(F.col("id")).cast("long").alias("comp"))
    rows = near_dedup._dealt(one, sigs, scratch)
    assert rows.count() <= n + 1 + -(-n // near_dedup.BLOCK) + 2
    # Three small components beside a large one, in few blocks.
    few = spark.createDataFrame([(7, 0, c, 0 if c < 600 else c // 3) for c in range(607)], "bucket long, band int, cls long, comp long")
    cells = {}
    for r in near_dedup._dealt(few, spark.range(700).select(F.col("id").alias("cls"), F.lit(50).cast("long").alias("size")), scratch).collect():
        cells.setdefault((r["host"], r["visit"]), []).append(r)
    met = [tuple(sorted((g["cls"], h["cls"]))) for rs in cells.values() for g in rs if g["guest"] for h in rs if not h["guest"] and h["comp"] != g["comp"] and (h["comp"] == g["big"] or h["cls"] > g["cls"])]
    comp = {c: 0 if c < 600 else c // 3 for c in range(607)}
    assert sorted(met) == sorted((a, b) for a, b in combinations(range(607), 2) if comp[a] != comp[b])


def test_near_dedup_crowded_bucket(spark):
    """Thousands of near copies of one text, and a few texts that share buckets with them but are linked otherwise or not at all."""
    r = random.Random(11)
    base = [f"w{k}" for k in range(80)]

    def changed(words, n):
        words = list(words)
        for k in r.sample(range(80), n):
            words[k] = f"x{r.randrange(10**6)}"
        return " ".join(words)

    rows = [(i, changed(base, 1), "s") for i in range(700)] + [(1000 + i, changed(base, r.choice((2, 3, 4))), "s") for i in range(60)]
    got = {x["doc_id"]: x["component_id"] for x in near_dedup.classify(docs(spark, rows)).collect()}
    sets = {i: {tuple(w[k:k + 5]) for k in range(76)} for i, t, _ in rows for w in [t.split()]}
    root = {i: i for i in sets}

    def find(x):
        return x if root[x] == x else find(root[x])

    for a, b in combinations(sorted(sets), 2):
        if find(a) != find(b) and 100 * len(sets[a] & sets[b]) >= 85 * len(sets[a] | sets[b]):
            p, q = sorted((find(a), find(b)))
            root[q] = p
    assert got == {i: find(i) for i in sets} and len(set(got.values())) > 1


def test_bayes_bounds():
    """The tail is that of the posterior, and bounds rise with the number compared."""
    rule = near_dedup.least_matches(85, 100)
    grid = (np.arange(200_000) + 0.5) / 200_000
    for n, m in rule:
        for k, ok in ((m - 1, False), (m, True)):
            log = k * np.log(grid) + (n - k) * np.log1p(-grid)
            p = np.exp(log - log.max())
            assert (p[grid >= 0.85].sum() / p.sum() >= near_dedup.MISS) == ok


def test_odd_rows(spark):
    d = docs(spark, ODD)
    n = len(ODD)
    assert near_dedup.classify(d).count() == n and quality_rules.judge(d).where("kept").count() == 0
    assert secret_scan.scan(d).count() == line_dedup.dedup(d).count() == bpe.digests(d).count() == quality_classifier.classify(d).count() == n
    p = packing.pack(d).toPandas()
    assert set(p.doc_id.dropna()) == {1, 2, 3, 4, 5} and (p.groupby("sequence_id").length.sum() <= 1024).all()
    empty = d.where(F.lit(False))
    for f in (near_dedup.classify, quality_rules.judge, secret_scan.scan, line_dedup.dedup, bpe.digests, packing.pack, quality_classifier.classify, bpe.encode_texts):
        assert f(empty).count() == 0


def test_secret_spans(spark):
    texts = ["", None, "token=token: abcdefgh", "API_KEY = 'abcdef1234' x", "passwd:12345", "é secret=\"abcdefg\" AKIA" + "A1" * 9, "AKIAX AKIA" + "B" * 16, "x" + "0a" * 12 + "g " + "f" * 23, "api-key=abcdefghi"]
    got = {r["doc_id"]: r for r in secret_scan.scan(docs(spark, [(i, t, "s") for i, t in enumerate(texts)])).select("doc_id", secret_scan.joined(F.col("found")).alias("s")).collect()}
    for i, t in enumerate(texts):
        spans = []
        for k, r in enumerate(secret_scan.RULES):
            spans += [(m.start(), k, r.kind, m.end()) for m in re.finditer(r.pattern, t or "", re.A | (re.I if r.any_case else 0)) if len(m[r.group]) >= r.least]
        assert got[i]["s"] == ",".join(f"{k}:{a}:{b}" for a, _, k, b in sorted(spans)), t
    red = {r["doc_id"]: r["text"] for r in secret_scan.redact(docs(spark, [(1, "é key api_key=abcdef1234 end", "s"), (2, "plain", "s")])).collect()}
    assert red == {1: "é key [secret] end", 2: "plain"}


def test_trigram_queries():
    q = secret_scan.trigram_query("ab[cd]e(fgh|xyz)+[0-9]+k")
    assert all(any(alt <= {t[i:i + 3] for i in range(len(t) - 2)} for alt in clause) for clause in q for t in ("abcefgh0k",)) and q
    assert secret_scan.trigram_query("[0-9a-f]+") == ()


def test_line_dedup(spark):
    rows = [(i, f"Own line {i}\n  Menu bar \n\nshared {i % 3}", f"s{i}") for i in range(15)] + [(99, "Menu bar", None)]
    got = {r["doc_id"]: (r["text"], r["n_removed"]) for r in line_dedup.dedup(docs(spark, rows)).collect()}
    assert got[0] == (rows[0][1], 0) and got[1] == ("Own line 1\n\nshared 1", 1) and got[99] == ("", 1)


def test_line_dedup_odd_rows(spark):
    """White space around lines, clashing names, and rows without ids; plain Python over the same rows."""
    r = random.Random(9)
    lines = ["Menu bar", "\tMenu bar\r", " Menu\u00a0bar", "\t", "", "\x0b \x0c", "Footer", "own"]
    rows = [(r.choice((None, k, k, k)), "\n".join(f"own {k}" if x == "own" else x for x in r.choices(lines, k=6)) if r.random() < 0.95 else None, r.choice((None, *(f"s{j}" for j in range(14))))) for k in range(80)]
    rows += [(None, "Menu bar\nx", "s1"), (None, "Menu bar\nx", "s2"), (3, "Footer", "s3")]
    d = spark.createDataFrame([(i, t, s, 1, 2, 3, 4) for i, t, s in rows], "doc_id long, text string, source string, gone int, _of int, n_removed int, line int")
    out = line_dedup.dedup(d)
    assert out.columns == ["doc_id", "text", "source", "gone", "_of", "line", "n_removed"]
    bare = lambda x: x.strip(" \t\n\x0b\x0c\r")
    sites, first = {}, {}
    for i, t, s in rows:
        for x in map(bare, (t or "").split("\n")):
            if x:
                sites.setdefault(x, set()).add(s)
                first[x] = min([y for y in (first.get(x), i) if y is not None], default=None)
    flagged = {x for x, s in sites.items() if len(s - {None}) >= 10}
    want = []
    for i, t, s in rows:
        keep = None if t is None else [x for x in t.split("\n") if not (bare(x) in flagged and first[bare(x)] is not None and first[bare(x)] != i)]
        want.append((i, None if t is None else "\n".join(keep), 0 if t is None else len(t.split("\n")) - len(keep)))
    assert len(flagged) >= 3 and sorted(((x["doc_id"], x["text"], x["n_removed"]) for x in out.collect()), key=repr) == sorted(want, key=repr)
    assert line_dedup.dedup(d.withColumn("doc_id", F.lit(None).cast("long"))).where("n_removed > 0").count() == 0


def test_secrets_without_ids(spark):
    """Rows without an id are scanned each by its own text; a column named found is replaced."""
    rows = [(None, f"password = abcdef{k}", "s") for k in range(5)] + [(None, "none here", "s"), (7, "x", "s"), (7, "token=abcdef99", "s")]
    got = secret_scan.scan(docs(spark, rows).withColumn("found", F.lit(1)).withColumn("can", F.lit(2)))
    assert sorted((r["text"], len(r["found"]), r["can"]) for r in got.collect()) == sorted((t, int("=" in t), 2) for _, t, _ in rows)


@pytest.mark.parametrize("file", ["word_bpe_49k.json"])
def test_bpe_round_trip(file):
    from tokenizers import Tokenizer

    lib, own = Tokenizer.from_file(_tokenizer_assets.path(file)), bpe.codec(_tokenizer_assets.path(file))
    r = random.Random(3)
    texts = ["", "It's ²½ ΑΣ İx", "<|endoftext|>a<|startoftext|>", "a" * 3000, "日本 é é \x1c\x85 '_'"] + ["".join(r.choice("abcdeé 's.,!1 \n") for _ in range(200)) for _ in range(40)]
    for t in texts:
        want = lib.encode(t, add_special_tokens=False).ids
        ids, decoded = own.encode(t)
        assert list(struct.unpack(f"<{len(ids) // 4}I", ids)) == want and decoded == lib.decode(want, skip_special_tokens=False) == own.decode(want)


def test_pair_tree():
    r = random.Random(1)
    keys = [r.randrange(100) for _ in range(37)]
    tree = bpe.PairTree(list(keys))
    for _ in range(200):
        i = r.randrange(37)
        keys[i] = r.randrange(100)
        tree.set(i, keys[i])
        assert tree.node[1] == min(keys)


def test_packing(spark):
    from tokenizers import Tokenizer

    lib = Tokenizer.from_file(packing.BYTE_FILE)
    rows = [(r["doc_id"], r["text"], "s") for r in spark.read.parquet(f"{SF}/documents.parquet").collect()] + [(5000, "<|endoftext|> x", "s"), (5001, None, "s")]
    p = packing.pack(docs(spark, rows)).toPandas()
    for i, t, _ in rows[:40] + rows[-2:]:
        ids = [*lib.encode(t or "", add_special_tokens=False).ids, 2]
        own = p[p.doc_id == i].sort_values("piece")
        assert own.length.sum() == len(ids) and (own.length.iloc[1:] == 1024).all()
        assert [zlib.crc32(struct.pack(f"<{n}I", *ids[s:s + n])) for s, n in zip(own.start, own.length)] == own.ids_crc32.tolist()
    q = p.sort_values(["sequence_id", "offset"])
    assert ((q.groupby("sequence_id").length.cumsum() - q.length) == q.offset).all() and q.groupby("sequence_id").length.sum().max() <= 1024
    assert p.sequence_id.nunique() <= -(-p.length.sum() // 1024) + 2


def test_bin_completion_is_optimal_on_small_cases():
    r = random.Random(2)

    def best(sizes, bins, cap):
        if not sizes:
            return len(bins)
        found = 99
        for i in range(len(bins)):
            if bins[i] + sizes[0] <= cap and bins[i] not in bins[:i]:
                found = min(found, best(sizes[1:], bins[:i] + [bins[i] + sizes[0]] + bins[i + 1:], cap))
        return min(found, best(sizes[1:], bins + [sizes[0]], cap))

    for _ in range(40):
        sizes = sorted((r.randint(2, 17) for _ in range(8)), reverse=True)
        counts = {s: sizes.count(s) for s in sizes}
        plan = packing.complete(counts, 20)
        used = {s: sum(dict(f).get(s, 0) * n for f, n in plan) for s in counts}
        assert used == counts and sum(n for _, n in plan) == best(sizes, [], 20)


def test_fillings_are_the_undominated_ones():
    """All sets that fit, less those that a set of the same room dominates: pieces of one can be put into pieces of the other, some left over."""
    from functools import lru_cache

    r = random.Random(6)

    @lru_cache(maxsize=None)
    def holds(big, small):
        """Whether pieces `small` can be put into pieces `big`."""
        if not small:
            return True
        return any(b >= small[0] and holds(tuple(sorted(big[:i] + big[i + 1:] + (b - small[0],), reverse=True)), small[1:]) for i, b in enumerate(big))

    for _ in range(60):
        left = {s: r.randint(1, 2) for s in r.sample(range(2, 14), 5)}
        room, sizes = r.randint(6, 22), sorted(left, reverse=True)
        sets = {tuple(sorted((s for s, n in zip(sizes, k) for _ in range(n)), reverse=True)) for k in product(*(range(left[s] + 1) for s in sizes))}
        sets = {x for x in sets if sum(x) <= room}
        best = {x for x in sets if not any(x != y and holds(y, x) for y in sets)}
        got = [(w, tuple(s for s, n in f for _ in range(n))) for w, f in packing.fillings(dict(left), sizes, room, room) if f is not None]
        assert [w for w, _ in got] == sorted(w for w, _ in got) and all(room - sum(x) == w for w, x in got) and len(got) == len(set(got))
        assert best <= {x for _, x in got} <= sets
        # Replacing by one piece at a time finds nearly all dominance; what it leaves is sets dominated by several pieces at once.
        assert len(got) <= len(best) + 2


def test_search_beats_best_fit():
    """Best-fit decreasing needs three bins here, the search two; on 40 random histograms it is never worse and often better; no bound is passed."""
    assert sum(n for _, n in packing.best_fit({6: 1, 5: 1, 3: 1, 2: 3}, 10)) == 3 and sum(n for _, n in packing.complete({6: 1, 5: 1, 3: 1, 2: 3}, 10)) == 2
    r, better = random.Random(5), 0
    for _ in range(40):
        counts = {}
        for s in (r.randint(100, 700) for _ in range(r.choice((30, 60)))):
            counts[s] = counts.get(s, 0) + 1
        plan, first = packing.complete(counts), sum(n for _, n in packing.best_fit(counts, 1024))
        bins = sum(n for _, n in plan)
        assert packing.lower_bound(counts, 1024) <= bins <= first and {s: sum(dict(f).get(s, 0) * n for f, n in plan) for s in counts} == counts
        better += bins < first
    assert better >= 8


def test_warc(spark):
    big = "<p>é" + "x" * 200
    rows = [(3, "u", big), (1, None, big), (2, "a b", "small"), (4, "v", "small"), (5, "w", None), (1, None, big), (6, "z", "\r\n\r\nWARC/1.1\r\n" * 20)]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string").withColumn("digest", F.lit("x"))
    clean = warc.normalised(warc.write(pages, Scratch(spark, "t"))).cache()
    got = sorted((r["page_id"], r["record_type"], r["refers_to"], r["payload_bytes"], r["payload_digest"]) for r in warc.read(clean).collect())
    size = lambda t: len((t or "").encode())
    digest = lambda t: hashlib.sha256((t or "").encode()).hexdigest()
    assert got == sorted((i, "revisit" if i == 3 else "response", 1 if i == 3 else None, size(t), digest(t)) for i, _, t in rows)
    assert {bytes(r["payload"] or b"") for r in warc.read(clean).collect()} == {(t or "").encode() for _, _, t in rows if t} | {b""}
    assert warc.read(warc.normalised(warc.write(pages.where("page_id = 77"), Scratch(spark, "t")))).count() == 0
    one = clean.first()
    content, index = warc.normalise(bytes(one["content"]))  # already normal: stays so
    assert content == bytes(one["content"]) and len(index) == len(one["sidecar"])


def test_warc_hot_payload(spark):
    """One payload on a third of the pages; broadcast, joined and common digests give the same rows."""
    rows = [(i, f"u{i}", "h" * 5000 if i % 3 == 0 else f"{i % 400:05d}" * 30) for i in range(6000)]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string").repartition(16)
    want, first = [], {}
    for i, _, t in rows:
        first.setdefault(t, i)
        want.append((i, len(t), hashlib.sha256(t.encode()).hexdigest(), "response" if first[t] == i else "revisit", None if first[t] == i else first[t]))
    for most, hot in ((1000, 1000), (1, 1000), (1, 10**9)):
        scratch = Scratch(spark, "t")
        clean = warc.normalised(scratch.save(warc.write(pages, scratch, most, hot), "x"))
        assert sorted(map(tuple, warc.read(clean, ("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to")).collect())) == want


def test_warc_streams():
    """One stream, one member per record, and members cut anywhere give the same records, whatever the step."""
    r = random.Random(4)
    data = [warc.record(i, "u", bytes(r.randrange(256) for _ in range(r.choice((0, 5, 3000)))) * r.choice((1, 40)), "d", None) for i in range(60)]
    whole, z = b"".join(data), lambda x: (lambda c: c.compress(x) + c.flush())(zlib.compressobj(1, wbits=31))
    cuts = sorted(r.sample(range(len(whole)), 7))
    for stream in (z(whole), b"".join(map(z, data)), b"".join(z(whole[a:b]) for a, b in zip([0, *cuts], [*cuts, len(whole)]))):
        for step in (1, 100, 1 << 16):
            assert list(warc.records_in(stream, step)) == data
    with pytest.raises(ValueError):
        list(warc.records_in(z(whole[:-9])))


def test_embeddings(spark):
    r = np.random.default_rng(0)
    base = r.standard_normal((12, 32))
    rows = [(i, (base[i % 12] + 0.12 * r.standard_normal(32)).tolist(), i % 2) for i in range(240)] + [(300 + i, base[0].tolist(), 0) for i in range(5)]
    odd = [(400, None, 0), (401, [0.0] * 32, 0), (402, [float("nan")] * 32, 0), (403, base[0].tolist(), None), (404, [1.0, None], 0), (405, [], 1), (406, [1.0, 2.0], 0)]
    df = spark.createDataFrame(rows + odd, "vec_id long, embedding array<float>, label int").withColumn("kept", F.lit(1))
    got = {x["vec_id"]: x for x in embedding_dedup.dedup(df).collect()}
    x = np.array([np.float32(v).astype(float) for _, v, _ in rows])
    lab, ids = np.array([c for *_, c in rows]), np.array([i for i, *_ in rows])
    u = x / np.linalg.norm(x, axis=1, keepdims=True)
    link = (u @ u.T >= 0.98) & (lab[:, None] == lab)
    np.fill_diagonal(link, False)
    comp = ids.copy()
    for _ in range(250):
        comp = np.minimum(comp, np.where(link, comp[None], 10**9).min(axis=1))
    assert link.sum() > 500 and [got[i]["n_links"] for i in ids] == link.sum(axis=1).tolist() and [got[i]["component_id"] for i in ids] == comp.tolist()
    assert all((got[i]["n_links"], got[i]["component_id"], got[i]["kept"]) == (0, i, True) for i, *_ in odd)


def test_embeddings_dense_cell(spark):
    """A cell of many near-equal but different vectors in several blocks, repeated rows, huge and tiny norms, and an empty table."""
    r = np.random.default_rng(3)
    base = r.standard_normal(48)
    rows = [(i, ((base + 0.15 * r.standard_normal(48)) * r.choice([1e-30, 1, 1e18])).astype(np.float32).tolist(), 1) for i in range(1300)] + [(5000, base.astype(np.float32).tolist(), 1)] * 3
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>, label int")
    got = sorted((x["vec_id"], x["n_links"], x["component_id"]) for x in embedding_dedup.dedup(df).collect())
    x = np.array([np.float32(v).astype(float) for _, v, _ in rows])
    u = x / np.linalg.norm(x, axis=1, keepdims=True)
    cos = u @ u.T
    sure = (np.abs(cos - 0.98) > 1e-12).all()
    link = cos >= 0.98
    np.fill_diagonal(link, False)
    assert sure and 1000 < link.sum() and [g[1] for g in got] == [int(n) for _, n in sorted((rows[k][0], link[k].sum()) for k in range(len(rows)))]
    assert embedding_dedup.dedup(df.where("vec_id < 0")).count() == 0


def test_unbiased_estimate():
    r = np.random.default_rng(5)
    x = r.standard_normal((4000, 64))
    x /= np.linalg.norm(x, axis=1, keepdims=True)
    y, code, factor = embedding_dedup.encode(x)
    q = np.roll(x, 1, axis=0) + x
    q /= np.linalg.norm(q, axis=1, keepdims=True)
    rotated = q @ embedding_dedup.rotation(64, 0)
    true = np.einsum("ij,ij->i", q, x)
    assert abs((np.einsum("ij,ij->i", rotated, code) / factor - true).mean()) < 0.01
    assert (embedding_dedup.upper_bounds(rotated, 0, code, factor) >= true).mean() > 0.999
    small, scale, slack = embedding_dedup.rounded(rotated)
    exact, near = np.einsum("ij,ij->i", rotated, code), np.einsum("ij,ij->i", small * scale[:, None], code)
    assert (np.abs(exact - near) <= slack).all() and slack.max() < 0.02


def test_html(spark):
    field = html_extract.trained()
    good = total = 0
    for page, labels in html_extract.labelled_pages(150, 77):
        found = field.decode(html_extract.blocks(page))
        good, total = good + sum(a == b for a, b in zip(found, labels)), total + len(labels)
    assert good / total > 0.97
    page = "<html><head><title>T</title><script>a</p></script></head><body><nav><ul><li><a href=/>Home</a></ul></nav><article><h1>Big &amp; bold</h1><p><b>First  line of the\n text.<br><p>Second one follows here.</article><div class=comments><p>Nice post.</p></div><footer>&copy; x"
    assert html_extract.main_text(page, field) == "Big & bold\nFirst line of the text.\nSecond one follows here."
    rows = spark.createDataFrame([(1, "u", None), (2, None, ""), (None, "u", "<p"), (4, "u", page), (4, "u", page)], "page_id long, url string, html string").withColumn("text", F.lit(1))
    assert html_extract.extract(rows).count() == 5


#: Hand-made pages with the text that a reader would take from them.
PAGES = [
    ("<article><p>One  two.</p><p><a href=\"x>link</a> Second part here, and more of it.</p></article>", "One two.\nlink Second part here, and more of it."),
    ("<article><h1>Head</h1><p title=\"a > b\">First one is here now.<p class='x' id=\"y\">A &lt;b&gt; &#0000065;&amp;&#x42; end of it.</article>", "Head\nFirst one is here now.\nA <b> A&B end of it."),
    ("<body><nav><ul><li><a href=/>Home</a><li><a href=/b>News</a></ul></nav><main><p>Plain text, 1 < 2 and 3 > 2 here.<br>Next line.</p></main><footer>&copy; 2024 x</footer>", "Plain text, 1 < 2 and 3 > 2 here. Next line."),
    ("<article><p>Text before it.</p><div class=\"ad\">Buy this now.</div><p>Text behind it, longer than that.</p></article><div class=\"comments\"><p>I like it.</p></div>", "Text before it.\nText behind it, longer than that."),
    ("<article><p>A sentence before a script.</p><script>if (a < b) { x = '</p>' }</script><style>p { }</style><!-- <p>not this</p> --><p>And a sentence behind.</p></article>", "A sentence before a script.\nAnd a sentence behind."),
    ("<main><p>Number &#99999999999999999999999999; and &#xD800; stay one sign here.</p></main>", "Number \ufffd and \ufffd stay one sign here."),
    ("<header><h2>Site name</h2></header><article><p>Unclosed <b>bold <i>and italic text goes on.<p>Second paragraph of the text.</article><aside><p>Related words.</p></aside>", "Unclosed bold and italic text goes on.\nSecond paragraph of the text."),
    ("", ""), ("<", ""), ("<a \"", ""), ("<!-- open <p>x</p>", ""), ("<script>x", ""),
]


@pytest.mark.parametrize("k", range(len(PAGES)))
def test_html_by_hand(k):
    page, want = PAGES[k]
    assert html_extract.main_text(page, html_extract.trained()) == want


def test_html_tokens():
    """Tags by other means: an unclosed quote ends its tag at the first >, a sound one hides it."""
    kinds = lambda page: [(t or "T") for _, t, _ in html_extract._tokens(page)]
    assert kinds('<a href="x>y</a>') == ["a", "T", "/a"] and kinds('<a href="x>y">z</a>') == ["a", "T", "/a"] and kinds("<a b='>'>x<c d=\">\"/>") == ["a", "T", "c"]
    assert kinds("a < b <3 </ x") == ["T"] and kinds("<title>a<b></TITLE >x") == ["title", "=title", "T"] and kinds("<script>a</scripts></script>b") == ["script", "=script", "T"]
    assert kinds("<p") == ["p"] and kinds("<!DOCTYPE x><?y><!--a--><p>") == ["p"]


@pytest.mark.parametrize("part", ['<a "x ', "<div>", "<div>x", "<li><span>", "</b>", "<!", "<!--", "<p>a<div>b", "&#9", "<ul><li>x", '<a href="', "<title>", "<p class=a>", "</script", "<svg>", "<td><tr>"])
def test_html_time_is_linear(part):
    """Four times the page takes about four times as long, and a long page passes quickly."""
    import time

    field = html_extract.trained()
    took = []
    for n in (20_000, 80_000):
        runs = []
        for _ in range(2):
            began = time.process_time()
            html_extract.main_text("<article><p>Start of a text.</p>" + part * n, field)
            runs.append(time.process_time() - began)
        took.append(min(runs))
    assert took[1] < 8 * took[0] + 0.5 and took[1] < 20


def test_html_against_a_tag_tree():
    """Every page of sf0.01 against a tree by the standard library's parser and plain rules on its tags and classes."""
    import duckdb
    from html.parser import HTMLParser

    class Tree(HTMLParser):
        def __init__(self):
            super().__init__(convert_charrefs=True)
            self.open, self.out, self.held = [], [], []

        def flush(self):
            text = " ".join("".join(self.held).split())
            inside = [t for t, _ in self.open]
            if text and "article" in inside and not {"nav", "aside", "footer", "form", "header"} & set(inside) and not any(c in ("ad", "comments") for _, c in self.open):
                self.out.append(text)
            self.held = []

        def handle_starttag(self, tag, attrs):
            if tag == "br":
                self.held.append(" ")
                return
            if tag not in ("a", "b", "i"):
                self.flush()
            if tag != "meta":
                self.open.append((tag, dict(attrs).get("class")))

        def handle_endtag(self, tag):
            if tag not in ("a", "b", "i"):
                self.flush()
            while any(t == tag for t, _ in self.open) and self.open.pop()[0] != tag:
                pass

        def handle_data(self, data):
            if not {"script", "style"} & {t for t, _ in self.open}:
                self.held.append(data)

    field = html_extract.trained()
    for (page,) in duckdb.sql("select html from '/root/testdata/sf0.01/pages.parquet'").fetchall():
        tree = Tree()
        tree.feed(page or "")
        tree.close()
        tree.flush()
        assert html_extract.main_text(page, field) == "\n".join(tree.out)


def test_html_empty_and_long(spark):
    rows = spark.createDataFrame([(1, "u", "<article><p>" + "Word after word. " * 100_000), (2, "u", "x" * 2_000_000)], "page_id long, url string, html string")
    got = {r["page_id"]: r["n_chars"] for r in html_extract.extract(rows).collect()}
    assert got[1] == len("Word after word. ") * 100_000 - 1
    assert html_extract.extract(rows.where("page_id = 9")).count() == 0


def test_classifier_held_out(spark):
    """The scorer agrees with the true labels, which it never saw, more often than the weak labels of single labellers would."""
    d = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    got = quality_classifier.classify(d).join(spark.read.parquet("/root/testdata/sf0.01/labels.parquet"), "doc_id").toPandas()
    weak = ((got.weak_label >= 0.5) == (got.quality == 1)).mean()
    assert (got.kept == (got.quality == 1)).mean() > 0.95 and weak > 0.95
    assert got[got.quality == 1].kept.mean() > 0.97 and got[got.quality == 0].kept.mean() < 0.1


def test_labellers_planted():
    """Planted rates come back: labellers of two votes, of one only, and such that abstain more on one class."""
    r = np.random.default_rng(1)
    true = np.array([[[.2, .3], [.7, .1], [.1, .6]], [[.5, .5], [.45, .05], [.05, .45]], [[.3, .95], [.7, .05], [0, 0]], [[.9, .3], [0, 0], [.1, .7]], [[.1, .1], [.8, .15], [.1, .75]], [[.4, .2], [.5, .1], [.1, .7]]])
    y = (r.random(60_000) < 0.8).astype(int)
    cast = np.array([[r.choice(3, p=true[k, :, c]) - 1 for k in range(6)] for c in y[:20_000]])
    pats, counts = np.unique(cast, axis=0, return_counts=True)
    share, rates = quality_classifier.fit_labellers(pats, counts)
    assert abs(share - y[:20_000].mean()) < 0.03 and np.abs(rates - true).max() < 0.03
    want = [((cast[:, k] == y[:20_000]) & (cast[:, k] >= 0)).sum() / (cast[:, k] >= 0).sum() for k in range(6)]
    assert np.abs(quality_classifier.accuracies(share, rates) - want).max() < 0.03


def test_labellers_brute_force():
    """Row by row in plain Python the rounds give the same numbers as on counted patterns."""
    r = random.Random(8)
    rows = [[r.choice((-1, 0, 1)) if r.random() < 0.3 else c for _ in range(4)] for c in (r.random() < 0.7 for _ in range(300))]
    rows = [[int(v) for v in x] for x in rows]
    p = [(x.count(1) + 1) / (sum(v >= 0 for v in x) + 2) for x in rows]
    for _ in range(25):
        share = (sum(p) + 1) / (len(rows) + 2)
        rates = [[[sum((q if c else 1 - q) for q, x in zip(p, rows) if x[k] == v) + 1 for c in (0, 1)] for v in (-1, 0, 1)] for k in range(4)]
        rates = [[[m[v][c] / sum(m[u][c] for u in range(3)) for c in (0, 1)] for v in range(3)] for m in rates]
        p = []
        for x in rows:
            good, bad = share, 1 - share
            for k, v in enumerate(x):
                good, bad = good * rates[k][v + 1][1], bad * rates[k][v + 1][0]
            p.append(good / (good + bad))
    pats, counts = np.unique(rows, axis=0, return_counts=True)
    own = quality_classifier.fit_labellers(pats, counts, 25)
    assert abs(own[0] - share) < 1e-9 and np.abs(own[1] - np.array(rates)).max() < 1e-9


def test_classifier_equal_rows(spark):
    """Where no row's hash is small enough for the sample, equal rows still train the scorer."""
    good = "This is a plain line of words that says a few things. " * 3
    for i in range(3):
        d = docs(spark, [(i, good, "a")] * 50)
        assert {r["score"] for r in quality_classifier.classify(d, 1).collect()} != {0.5}


def test_quantile_sketch_merges(spark):
    v = spark.range(1, 5000).selectExpr("id % 977 as value", "id % 2 as part")
    whole = {r["bin"]: r["n"] for r in quality_rules.sketch(v, [], "value").collect()}
    parts = quality_rules.sketch(v, ["part"], "value").groupBy("bin").agg(F.sum("n").alias("n"))
    assert whole == {r["bin"]: r["n"] for r in parts.collect()}
    p = quality_rules.PRECISION
    assert all(abs(b - x) <= x / 2 ** (p - 1) for x in (1, 31, 32, 33, 977) for b in [x >> max(x.bit_length() - p, 0) << max(x.bit_length() - p, 0)])


def test_fences_adapt(spark):
    """Every measure's fence follows its group: each differs between groups, a group of other habits moves its own fences alone, and no constant sets them."""
    d = spark.read.parquet("/root/testdata/sf0.1/documents.parquet").select("doc_id", "text", "lang", "source")
    stats = quality_rules.measure(d).cache()
    names = [f"{k}_fence" for k in quality_rules.MEASURES]
    rows = {(r["lang"], r["source"]): r for r in quality_rules.fences(stats).collect()}
    assert sum(len({r[c] for r in rows.values()}) >= 3 for c in names) >= 5
    one = next(k for k in rows if k[0] == "en")
    scaled = {"n_other": 3, "n_ends": 3, "n_dup_lines": 1, "n_repeat_words": 1, "n_capital_words": 3}
    ours = F.expr(f"lang = '{one[0]}' and source = '{one[1]}'")
    moved = stats
    for c, n in scaled.items():
        moved = moved.withColumn(c, F.when(ours, F.col(c) * n).otherwise(F.col(c)))
    after = {(r["lang"], r["source"]): r for r in quality_rules.fences(moved).collect()}
    assert after[one]["other_rate_fence"] > 2 * rows[one]["other_rate_fence"] and after[one]["end_rate_fence"] > 2 * rows[one]["end_rate_fence"]
    others = [k for k in rows if k != one]
    assert all(after[k]["word_length_fence"] == rows[k]["word_length_fence"] for k in others)
    kept = quality_rules._verdict(stats, quality_rules.fences(stats)).join(spark.read.parquet("/root/testdata/sf0.1/labels.parquet"), "doc_id").toPandas()
    clean, junk = kept[(kept.quality == 1) & ~kept.base_failed], kept[kept.quality == 0]
    assert clean.kept.mean() > 0.98 and junk.kept.mean() < 0.02


def plain_pipeline(con, rows):
    """Stages one to four by other means: SQL for the quality rules, plain Python for the rest; rows are (doc_id, text, lang, source, n_chars)."""
    from stopseq.llm import oracles

    con.sql("create or replace table documents(doc_id bigint, text varchar, lang varchar, source varchar, n_chars bigint)")
    con.executemany("insert into documents values (?, ?, ?, ?, ?)", rows)
    good = {r[0] for r in con.sql(f"select doc_id from ({oracles.OP2}) where kept").fetchall()}
    rows = [r for r in rows if r[0] in good]
    steps = [rows]
    bare = lambda x: x.strip(" \t\n\x0b\x0c\r")
    sites, first = {}, {}
    for i, t, _, s, _ in rows:
        for x in filter(None, map(bare, t.split("\n"))):
            sites.setdefault(x, set()).add(s)
            first[x] = min(first.get(x, i), i)
    out = []
    for i, t, lang, s, n in rows:
        left = "\n".join(x for x in t.split("\n") if not bare(x) or len(sites[bare(x)]) < 10 or first[bare(x)] == i)
        if left == t or bare(left):
            out.append((i, left, lang, s, n if left == t else len(left)))
    rows = out
    steps.append(rows)
    sets = {}
    for i, t, *_ in rows:
        w = re.sub("[A-Z]", lambda m: m[0].lower(), t).split()
        sets[i] = {tuple(w[k:k + 5]) for k in range(max(1, len(w) - 4))}
    root = {i: i for i in sets}

    def find(x):
        return x if root[x] == x else find(root[x])

    for a, b in combinations(sorted(sets), 2):
        if 100 * len(sets[a] & sets[b]) >= 80 * len(sets[a] | sets[b]):
            p, q = sorted((find(a), find(b)))
            root[q] = p
    rows = [r for r in rows if find(r[0]) == r[0]]
    steps.append(rows)
    out = []
    for i, t, lang, s, n in rows:
        spans = sorted((m.start(), m.end()) for r in secret_scan.RULES for m in re.finditer(r.pattern, t, re.A | (re.I if r.any_case else 0)) if len(m[r.group]) >= r.least)
        text, at = "", 0
        while spans:
            a, b = spans.pop(0)
            while spans and spans[0][0] <= b:
                b = max(b, spans.pop(0)[1])
            text, at = text + t[at:a] + "[secret]", b
        text += t[at:]
        out.append((i, text, lang, s, n if at == 0 else len(text)))
    return [*steps, out]


def test_pipeline_brute_force(spark):
    """Every stage on its own input, and the packed pieces, against plain Python, SQL and the public tokenizer; ids are distinct here."""
    import duckdb
    from tokenizers import Tokenizer

    import corpus_pipeline

    src = spark.read.parquet(f"{SF}/documents.parquet").select("doc_id", "text", "lang", "source", "n_chars")
    rows = [tuple(r) for r in src.collect()]
    long = "\n".join(f"Plain words number {k} stand in this line, and it ends here." for k in range(40))
    rows += [(9000 + k, f"{long}\nCommon footer line.\n" + (f"My password = hunter{k}22 and AKIA{'B' * 16}." if k % 3 == 0 else ""), "en", f"t{k}", 5) for k in range(12)]
    rows += [(9100, None, "en", "t0", None), (9101, "", None, None, 0), (9102, "\t", "en", None, 1), (9103, "Common footer line.\n" * 30, "en", "t1", 1)]
    d = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long").withColumn("kept", F.lit(1)).withColumn("n_removed", F.lit("x"))
    want = plain_pipeline(duckdb.connect(), rows)
    for k, (name, stage) in enumerate(corpus_pipeline.STAGES[:-1]):
        d = stage(spark, d, SF).cache()
        assert d.columns == ["doc_id", "text", "lang", "source", "n_chars"]
        assert sorted(map(tuple, d.collect()), key=repr) == sorted(want[k], key=repr), name
    packed = corpus_pipeline.STAGES[-1][1](spark, d, SF).toPandas()
    lib = Tokenizer.from_file(packing.BYTE_FILE)
    for i, t, *_ in want[-1]:
        ids = [*lib.encode(t, add_special_tokens=False).ids, 2]
        own = packed[packed.doc_id == i].sort_values("piece")
        assert [zlib.crc32(struct.pack(f"<{n}I", *ids[s:s + n])) for s, n in zip(own.start, own.length)] == own.ids_crc32.tolist() and own.length.sum() == len(ids)
    assert packed.doc_id.nunique() == len(want[-1]) and packed.groupby("sequence_id").length.sum().max() <= 1024


def test_pipeline_of_empty_tables(spark):
    import corpus_pipeline

    d = docs(spark, [(1, None, "a"), (2, "", None), (None, " \n", "b")])
    for empty in (d, d.where(F.lit(False))):
        for _, stage in corpus_pipeline.STAGES:
            empty = stage(spark, empty, SF)
        assert empty.count() == 0


def test_pipeline_stages(spark):
    import corpus_pipeline

    names = [n for n, _ in corpus_pipeline.STAGES]
    assert len(names) == 5
    d = spark.read.parquet(f"{SF}/documents.parquet")
    out = d
    for name, stage in corpus_pipeline.STAGES[:-1]:
        out = stage(spark, out, SF).cache()
        assert out.columns == ["doc_id", "text", "lang", "source", "n_chars"]
    labels = {r["doc_id"]: r["quality"] for r in spark.read.parquet(f"{SF}/labels.parquet").collect()}
    kept = [r["doc_id"] for r in out.collect()]
    assert len(kept) == len(set(kept)) and not any(labels.get(i) == 0 for i in kept)
    assert corpus_pipeline.run(spark, SF).count() > 0
