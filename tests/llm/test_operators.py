"""The ten operators on small fixtures: brute force, round trips, and odd rows."""

import math
import re
import zlib
from collections import Counter, defaultdict

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from geoindex.llm import ann, jaccard, kernels, langid, licenses, mixing, packing, quality, token_files, tokens, toxicity, warc
from geoindex.llm.components import components
from geoindex.llm.queries import vocabulary_path

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, rank int, bucket string, token string, label string, block int, score double, id long, node long"
LONG = " ".join(f"word{k % 977} other{k}" for k in range(30000))
BASE = " ".join(f"w{k}" for k in range(60))
ODD = [
    (1, None, "en", "a"), (2, "", None, "a"), (3, "   \n\t", "en", None), (4, "one two", "en", "a"), (5, "ONE two", "en", "b"),
    (6, BASE, "en", "b"), (7, BASE + " extra", "en", "b"), (8, BASE, "en", "c"), (9, BASE.replace("w5 ", "zz "), "en", "c"),
    (10, LONG, "en", "a"), (11, "Released under the MIT License.\nText", "de", "a"), (11, "Released under the MIT License.\nText", "de", "a"), (None, "no id here at all", "fr", None),
    (12, "déjà vu <|endoftext|> ok, it's fine", "fr", "a"), (13, "123 456 !!", "en", "a"),
]


def frame(spark, rows):
    return spark.createDataFrame([(*r, None if r[1] is None else len(r[1]), 7, "b", "t", "l", 1, 0.5, 3, 4) for r in rows], SCHEMA)


@pytest.fixture(scope="module")
def odd(spark):
    return frame(spark, ODD)


@pytest.fixture(scope="module")
def empty(spark):
    return frame(spark, [])


def sets_of(rows, width):
    out = []
    for _, t, *_ in rows:
        w = re.findall(r"[^\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m[0].lower(), t or ""))
        out.append({tuple(w[k : k + width]) for k in range(len(w) - width + 1)} if len(w) >= width else ({tuple(w)} if w else set()))
    return out


def brute_components(rows, width, percent):
    sets = sets_of(rows, width)
    root = list(range(len(rows)))

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for a in range(len(rows)):
        for b in range(a):
            both = len(sets[a] & sets[b])
            if both and 100 * both >= percent * (len(sets[a]) + len(sets[b]) - both):
                root[find(a)] = find(b)
    low = defaultdict(lambda: None)
    for k, r in enumerate(rows):
        if r[0] is not None:
            f = find(k)
            low[f] = r[0] if low[f] is None else min(low[f], r[0])
    return sorted((r[0] if r[0] is not None else -1, len(sets[k]), low[find(k)] if low[find(k)] is not None else -1) for k, r in enumerate(rows))


def jaccard_rows(df):
    return sorted((-1 if r[0] is None else r[0], r[1], -1 if r[2] is None else r[2]) for r in df.select("doc_id", "n_shingles", "component_id").collect())


def test_jaccard_odd_rows(spark, odd, empty):
    assert jaccard_rows(jaccard.jaccard_components(odd)) == brute_components(ODD, 4, 85)
    assert jaccard.jaccard_components(empty).count() == 0


def test_jaccard_trees_and_blocks(spark, monkeypatch):
    """Families of near copies and a passage shared by all, with groups dealt as pairs of small blocks and joined by trees."""
    monkeypatch.setattr(jaccard, "SMALL", 2)
    rng = np.random.default_rng(4)
    passage = [f"p{k}" for k in range(40)]
    rows = []
    for family in range(12):
        words = passage + [f"f{family}_{k}" for k in range(rng.integers(8, 40))]
        for _ in range(8):
            w = list(words)
            for k in rng.integers(40, len(w), rng.integers(0, 3)):
                w[k] = f"x{rng.integers(1000)}"
            rows.append((len(rows), " ".join(w), "en", "a"))
    got = jaccard.jaccard_components(frame(spark, rows), 4, 85, block=5)
    assert jaccard_rows(got) == brute_components(rows, 4, 85)


def brute_links(rows, width, percent):
    sets = sets_of(rows, width)
    reach = lambda a, b: bool(a & b) and 100 * len(a & b) >= percent * len(a | b)
    return [sum(reach(s, t) for j, t in enumerate(sets) if j != k) for k, s in enumerate(sets)]


def test_jaccard_finds_every_link(spark, odd, monkeypatch):
    rng = np.random.default_rng(6)
    rows = [(k, " ".join(f"w{j}" if j not in set(rng.integers(0, 120, 2)) else f"x{k}" for j in range(120)), "en", "a") for k in range(30)]
    rows += [(30, rows[0][1], "en", "a"), (31, "other words stand here alone", "en", "a")]
    want = brute_links(rows, 4, 85)
    assert sum(want) > 2 * len(rows)
    for small in (16, 2):
        monkeypatch.setattr(jaccard, "SMALL", small)
        got = {r["doc_id"]: r["n_links"] for r in jaccard.link_counts(frame(spark, rows), 4, 85, block=7).collect()}
        assert [got[r[0]] for r in rows] == want
    links = jaccard.jaccard_links(frame(spark, rows), 4, 85).collect()
    twins = sum(n * (n - 1) for n in Counter(map(frozenset, sets_of(rows, 4))).values())
    assert twins and sum(2 * r["class_size"] * r["other_size"] for r in links) + twins == sum(want)
    got = Counter((r["doc_id"], r["n_links"]) for r in jaccard.link_counts(odd).collect())
    assert got == Counter(zip((r[0] for r in ODD), brute_links(ODD, 4, 85)))


def test_signature_tree_loses_no_pair():
    rng = np.random.default_rng(5)
    base = rng.integers(0, 1 << 62, 400).astype(np.uint64)
    sets = [np.unique(np.where(rng.random(300) < 0.93, base[:300], rng.integers(0, 1 << 62, 300).astype(np.uint64))[: rng.integers(200, 300)]) for _ in range(60)]
    sets += [np.unique(rng.integers(0, 1 << 62, 250).astype(np.uint64)) for _ in range(60)]
    n = np.array([len(s) for s in sets])
    order = np.argsort(n, kind="stable")
    sets, n = [sets[k] for k in order], n[order]
    tree = jaccard.SignatureTree(n, jaccard._matrix([jaccard.bitmap(s) for s in sets]), np.arange(len(sets)))
    x, y, bound = jaccard.tree_join(tree, tree, 80, True)
    assert all(b >= len(np.intersect1d(sets[i], sets[j])) / len(np.union1d(sets[i], sets[j])) - 1e-9 for i, j, b in zip(x, y, bound))
    found = set(zip(x.tolist(), y.tolist()))
    pairs = [(a, b) for a in range(len(sets)) for b in range(a + 1, len(sets))]
    both = {p: len(np.intersect1d(sets[p[0]], sets[p[1]])) for p in pairs}
    want = {p for p in pairs if 100 * both[p] >= 80 * (n[p[0]] + n[p[1]] - both[p])}
    assert want <= found and len(found) < len(pairs)


def doubling_words(size=1024):
    """Two words over two letters whose polynomial hashes modulo 2**64 are equal for every base."""
    bits = [bin(k).count("1") & 1 for k in range(size)]
    return ["".join("ab"[b ^ flip] for b in bits) for flip in (0, 1)]


def test_words_that_polynomials_confuse(spark):
    one, two = doubling_words()
    rows = [(1, one, "en", "a"), (2, two, "en", "a"), (3, f"x {one} y z", "en", "a"), (4, f"x {two} y z", "en", "a"), (5, one + one, "en", "a"), (6, one + two, "en", "a")]
    assert jaccard_rows(jaccard.jaccard_components(frame(spark, rows))) == brute_components(rows, 4, 85)
    want = Counter((i, crc(tokens_of(t))) for i, t, *_ in rows)
    docs = frame(spark, rows)
    assert Counter(map(tuple, packing.best_fit_pack(docs, vocabulary_path()).select("doc_id", "ids_crc32").collect())) == want
    assert Counter(map(tuple, token_files.token_files(docs, vocabulary_path()).select("doc_id", "ids_crc32").collect())) == want


def test_word_hashes_tell_spans_apart():
    rng = np.random.default_rng(12)
    words = sorted({bytes(rng.integers(97, 100, rng.integers(1, 80), dtype=np.uint8)) for _ in range(4000)})
    raw = np.frombuffer(b" ".join(words) + b" " + b" ".join(w.upper() for w in words), np.uint8)
    found = kernels.words_of(raw, np.array([0, len(raw)]), kernels.BLANKS)
    assert len(np.unique(found.hash)) == len(words) and (found.hash[: len(words)] == found.hash[len(words) :]).all()
    for size in (4, 6, 8):
        got, which = kernels.prefix_hash(found, size)
        assert len(np.unique(got)) == len({w[:size] for w in words if len(w) > size}) and len(which) == 2 * sum(len(w) > size for w in words)


def test_representatives_of_rows_without_good_ids(spark, empty):
    near = BASE + " extra"
    rows = [(None, "alpha beta gamma delta epsilon zeta", "en", "a"), (None, "quite another text of seven words here", "en", "a"), (5, "the third one has some words too", "en", "a"), (5, "and a fourth that is like no other", "en", "a"),
            (7, BASE, "en", "a"), (7, BASE, "en", "a"), (8, near, "en", "a"), (None, BASE, "en", "a"), (9, "", "en", "a"), (9, "", "en", "a"), (None, None, "en", "a")]
    docs = frame(spark, rows)
    for c in ("_id", "none", "doc", "mark", "_mark", "component", "print"):
        docs = docs.withColumn(c, F.lit(3))
    kept = jaccard.keep_representatives(docs, 5, 80)
    assert kept.columns == docs.columns
    want = Counter((r[0], r[1]) for k, r in enumerate(rows) if k not in (5, 6, 7))
    assert Counter((r["doc_id"], r["text"]) for r in kept.collect()) == want
    assert jaccard.keep_representatives(empty, 5, 80).count() == 0


@pytest.fixture(scope="module")
def clashing(odd):
    for c in ("_id", "_pred", "_score", "_position", "at", "mark", "predicted", "position", "held_out", "lang_pred", "place"):
        odd = odd.withColumn(c, F.lit("x"))
    return odd


def test_pipeline_stages_on_odd_rows(spark, clashing):
    """Null, repeated and clashing ids, empty texts, clashing columns and an empty table in every stage."""
    corpus_pipeline = pytest.importorskip("corpus_pipeline")
    sf = "/root/testdata/sf0.001"
    rows = Counter((r[0], r[1]) for r in ODD)
    for docs, all_rows in ((clashing, rows), (clashing.limit(0), Counter())):
        for name, stage in corpus_pipeline.STAGES:
            out = stage(spark, docs if name != "best-fit packing" else docs.withColumn("mix_place", F.col("n_chars")), sf)
            if name == "best-fit packing":
                assert Counter(r["doc_id"] for r in out.where("piece = 0").collect()) == Counter(k[0] for k in all_rows.elements())
                continue
            assert [c for c in out.columns if c != "mix_place"] == docs.columns
            got = Counter((r["doc_id"], r["text"]) for r in out.collect())
            assert got <= all_rows
            if name.startswith("mixing"):
                assert got == all_rows
    langs = {(r["doc_id"], r["text"]) for r in corpus_pipeline.keep_known_language(spark, clashing, sf).collect()}
    predicted = {(r["doc_id"], r["text"]): r for r in langid.identify(clashing).join(clashing.select("doc_id", "text"), "doc_id").collect()}
    assert langs and all(predicted.get(k) is None or predicted[k]["lang_pred"] != "und" for k in langs)


def test_components_of_chains_and_stars(spark):
    links = [(k, k + 1) for k in range(50)] + [(100, k) for k in range(101, 140)] + [(7, 7)]
    for bound in (1 << 20, 0):
        got = {r["node"]: r["component"] for r in components(spark.createDataFrame(links, "u long, v long"), one_task=bound).collect()}
        assert got == {k: 0 for k in range(51)} | {k: 100 for k in range(100, 140)}
    assert components(spark.createDataFrame([], "u long, v long")).count() == 0


def test_packing_plan_is_whole_and_tight():
    rng = np.random.default_rng(6)
    hist = Counter(rng.integers(1, 65, 3000).tolist()) | Counter({64: 40})
    runs, sequences = packing.plan_best_fit(dict(hist), 64)
    room = defaultdict(list)
    for length, rank, n, first, offset in runs:
        for k in range(n):
            room[first + k].append((offset, length, rank + k))
    for parts in room.values():
        parts.sort()
        assert all(a + la == b for (a, la, _), (b, _, _) in zip(parts, parts[1:])) and parts[0][0] == 0 and parts[-1][0] + parts[-1][1] <= 64
    seats = Counter((length, rank) for parts in room.values() for _, length, rank in parts)
    assert set(seats.values()) == {1} and len(seats) == sum(hist.values()) and len(room) == sequences
    assert sequences <= 1.02 * math.ceil(sum(k * v for k, v in hist.items()) / 64) + 1
    assert packing.plan_best_fit({}, 64) == ([], 0)


def tokens_of(text):
    from tokenizers import Tokenizer

    return Tokenizer.from_file(vocabulary_path()).encode(text or "", add_special_tokens=False).ids + [1]


def crc(ids):
    return zlib.crc32(np.array(ids, "<u4").tobytes())


def test_packing_and_token_files(spark, odd, empty):
    path = vocabulary_path()
    got = packing.best_fit_pack(odd, path).collect()
    want = Counter()
    for i, t, *_ in ODD:
        ids = tokens_of(t)
        for p in range(0, len(ids), 4096):
            want[i, p // 4096, p, min(4096, len(ids) - p), crc(ids[p : p + 4096])] += 1
    assert Counter((r["doc_id"], r["piece"], r["start"], r["length"], r["ids_crc32"]) for r in got) == want
    seqs = defaultdict(list)
    for r in got:
        seqs[r["sequence_id"]].append((r["offset"], r["length"]))
    for parts in seqs.values():
        parts.sort()
        assert parts[0][0] == 0 and all(a + n == b for (a, n), (b, _) in zip(parts, parts[1:])) and sum(n for _, n in parts) <= 4096
    assert packing.best_fit_pack(empty, path).count() == 0 and token_files.token_files(empty, path).count() == 0
    for bound in (2000, 16 << 20):
        files = token_files.token_files(odd, path, file_bytes=bound)
        start, want = 0, Counter((i, len(tokens_of(t)), crc(tokens_of(t))) for i, t, *_ in ODD)
        rows = sorted(files.collect(), key=lambda r: r["start"])
        for r in rows:
            assert r["start"] == start
            start += r["n_tokens"]
        assert [r["doc_id"] for r in rows] == sorted((r[0] for r in ODD), key=lambda i: -1 if i is None else i)
        assert Counter((r["doc_id"], r["n_tokens"], r["ids_crc32"]) for r in rows) == want


def test_token_cache_over_generations(monkeypatch):
    monkeypatch.setattr(tokens, "CACHE_WORDS", 40)
    cache = tokens.TokenCache(vocabulary_path())
    rng = np.random.default_rng(3)
    texts = [" ".join(f"{'aé&'[k % 3]}word{k}" for k in rng.zipf(1.3, 30).tolist() if k < 10**9) for _ in range(60)] + [None, "", "<|endoftext|> Word7"]
    for at in range(0, len(texts), 4):
        part = texts[at : at + 4]
        ids, off = cache.encode(pa.array(part, pa.string()))
        assert [ids[a:b].tolist() for a, b in zip(off, off[1:])] == [cache.tokenizer.encode(t or "", add_special_tokens=False).ids for t in part]


def test_ranks_are_those_of_the_corpus(spark, odd, tmp_path):
    manifest = token_files.write_token_files(odd, vocabulary_path(), str(tmp_path), file_bytes=2000)
    assert manifest.count() > 1 and not list(tmp_path.glob("*.raw"))
    seen = Counter(i for _, t, *_ in ODD for i in tokens_of(t))
    by_rank = np.frombuffer((tmp_path / token_files.RANKS).read_bytes(), "<u4").tolist()
    assert by_rank == sorted(seen, key=lambda i: (-seen[i], i))


def test_rank_coding_round_trip():
    rng = np.random.default_rng(7)
    for n in (0, 1, 3, 4, 5, 1000):
        values = (rng.integers(0, 1 << 32, n) >> rng.integers(0, 32, n)).astype(np.uint32)
        assert (token_files.decode_ranks(*token_files.encode_ranks(values), n) == values).all()
    ids = rng.integers(0, 70000, 5000).astype(np.uint32)
    by_rank = rng.permutation(70000).astype(np.uint32)
    blob = token_files.encode_file(token_files.plain_file(np.arange(5), 2, np.full(5, 1000), ids), np.argsort(by_rank).astype(np.uint32))
    d, none, c, x = token_files.decode_file(blob, by_rank)
    assert (d == np.arange(5)).all() and none == 2 and (c == 1000).all() and (x == ids).all()


@pytest.mark.parametrize("shares", [[1, 1], [3, 1], [500, 300, 200, 24], [7, 6, 5, 4, 3, 2, 1], [1]])
def test_pfair_lag(shares):
    slots = mixing.pfair_frame(shares)
    frame_ = sum(shares)
    assert sorted(s for own in slots for s in own) == list(range(frame_))
    for own, a in zip(slots, shares):
        done = np.searchsorted(own, np.arange(frame_ + 1))
        assert (np.abs(np.arange(frame_ + 1) * a / frame_ - done) < 1).all()


def test_mixing_keeps_the_given_targets():
    weights = [0.6] + [0.4 / 19] * 19
    for targets in (weights, [x**0.5 for x in [100_000] + [11_000] * 19]):
        phases = mixing.plan_phases([20_000] * 20, targets, 64)
        counts = np.array(phases[0]["frames"])
        t = np.arange(len(counts)) * phases[0]["frame"]
        assert len(t) > 300 and (counts.sum(axis=1) == t).all()
        assert (np.abs(counts - t[:, None] * np.array(targets) / sum(targets)) < 1 + 1e-6).all()


def test_mixed_rows_follow_the_given_targets(spark):
    rows = [(k, "t", "en", "hot" if k % 3 else f"s{k % 9}") for k in range(9000)]
    weights = {"hot": 0.62, "s0": 0.1234, "s3": 0.1566, "s6": 0.1}
    got = mixing.mix_sources(frame(spark, rows), weights, block_docs=2, frame=32).where("phase = 0").select("slot", "source").distinct().orderBy("slot").collect()
    assert [r["slot"] for r in got] == list(range(len(got))) and len(got) > 1000
    for s, w in weights.items():
        placed = np.cumsum([r["source"] == s for r in got])
        assert (np.abs(placed - w * np.arange(1, len(got) + 1)) < 1 + 1e-6).all()


def test_mixing_odd_rows(spark, odd, empty):
    got = mixing.mix_sources(odd, {"a": 3.0, "b": 1.0}, block_docs=2, frame=16).collect()
    assert Counter(r["doc_id"] for r in got) == Counter(r[0] for r in ODD)
    assert len({r["position"] for r in got}) == len(got)
    many = frame(spark, [(k, "t", "en", f"s{k % 1500}") for k in range(3000)])
    assert mixing.mix_sources(many).select("position").distinct().count() == 3000
    assert mixing.mix_sources(empty).count() == 0
    assert mixing.in_mixed_order(odd).count() == len(ODD)
    with pytest.raises(ValueError):
        mixing.mix_sources(odd, {"a": -1.0})
    phases = mixing.plan_phases([5, 100, 3], [1, 1, 2], 64)
    assert sum(p["length"] for p in phases) == 108 and phases[-1]["tasks"][0]["end"] == 100


def test_native_scans_of_odd_rows(spark, odd, empty):
    import duckdb

    documents = odd.toArrow()
    con = duckdb.connect()
    con.register("documents", documents)
    plain = lambda rows: sorted(tuple("~" if v is None or v != v else str(v) for v in r) for r in rows)
    for run, sql in ((licenses.scan_licenses, licenses.oracle_sql()), (quality.quality_rules, quality.oracle_sql())):
        df = run(odd)
        cursor = con.execute(sql)
        names = [c[0] for c in cursor.description]
        assert plain(df.select(*names).collect()) == plain(cursor.fetchall())
        assert run(empty).count() == 0
        plan = df._jdf.queryExecution().executedPlan().toString()
        assert not re.search("Python|Pandas|Arrow", plan)


def test_license_containment(spark):
    rows = [(1, "You may obtain a copy: redistribution and use in source and binary forms, with or without modification, are permitted provided the following conditions are met", "en", "a"), (2, "mit license mit License", "en", "a"), (3, "submit license; MIT-License", "en", "a")]
    got = {r["doc_id"]: r for r in licenses.scan_licenses(frame(spark, rows)).collect()}
    assert got[1]["labels"] == "bsd" and 0.8 <= got[1]["score"] < 1 and got[1]["n_base"] == 0
    assert (got[2]["n_base"], got[2]["first_word"], got[2]["last_word"]) == (2, 0, 2)
    assert (got[3]["n_base"], got[3]["first_word"], got[3]["base_labels"]) == (1, 2, "mit")


def test_license_rows_and_wrapped_templates(spark):
    wrapped = "Some code\nRedistribution and use in source and binary forms,\nwith or without modification, are permitted\nprovided that the following conditions are met:\nend"
    rows = [(None, "released under the mit license", "en", "a"), (None, "plain text only", "en", "a"), (4, "all rights reserved.", "en", "a"), (4, "all of us reserved a table", "en", "a"), (5, wrapped, "en", "a"), (6, wrapped.replace("\n", "\n" + "x " * 20 + "\n"), "en", "a")]
    got = sorted(((r["doc_id"] or 0, r["labels"], r["score"]) for r in licenses.scan_licenses(frame(spark, rows)).collect()))
    assert got == [(0, "", 0.0), (0, "mit", 1.0), (4, "", 0.0), (4, "proprietary", 1.0), (5, "bsd", 1.0), (6, "", 0.0)]


def test_cleaned_text(spark):
    text = "Home | About | Contact | Login\nThe first line is kept as it is.\n\nThe first line is kept as it is.\nTOO MANY CAPITAL LETTERS IN HERE\nshort\nAnother plain line that stays in the text"
    got = quality.clean_documents(frame(spark, [(1, text, "en", "a"), (2, None, "en", "a")])).collect()
    assert [r["cleaned_text"] for r in got] == ["The first line is kept as it is.\nAnother plain line that stays in the text", ""]


def test_quality_lines(spark):
    menu = "Home | About | Contact | Login\n" * 8 + "A plain sentence of some words that stays in the text."
    prose = "\n".join(f"This is sentence number {k} of an ordinary text about thing{k}." for k in range(9))
    got = {r["doc_id"]: r for r in quality.quality_rules(frame(spark, [(1, menu, "en", "a"), (2, prose, "en", "a")])).collect()}
    assert not got[1]["kept"] and got[1]["n_dup_lines"] == 7 and got[2]["kept"]


def test_warc_round_trip(spark):
    big = "<p>" + "x" * 200
    rows = [(5, "http://a", big), (2, "http://b\r\nX: y", big), (9, None, big), (1, "http://c", "short"), (3, "http://d", "short"), (4, "http://e", None), (None, "http://f", big), (6, "http://g", "é\r\n\r\nWARC/1.1\r\n" + big)]
    pages = spark.createDataFrame([(*r, "x", 1) for r in rows], "page_id long, url string, html string, digest string, first long")
    got = {r["page_id"]: r for r in warc.archive_round_trip(pages).collect()}
    assert {k: (r["record_type"], r["refers_to"]) for k, r in got.items()} == {5: ("revisit", 2), 2: ("response", None), 9: ("revisit", 2), 1: ("response", None), 3: ("response", None), 4: ("response", None), None: ("response", None), 6: ("response", None)}
    assert all(r["payload_bytes"] == len((h or "").encode()) for i, _, h in rows for r in [got[i]])
    assert warc.archive_round_trip(pages.limit(0)).count() == 0


def test_warc_normaliser(tmp_path):
    import gzip

    records = [warc.record(k, f"http://{k}", b"z" * k * 1000, "d", None if k % 2 else 1) for k in range(1, 6)]
    raw = tmp_path / "a.warc.gz"
    raw.write_bytes(gzip.compress(b"".join(records[:3])) + gzip.compress(b"".join(records[3:])))
    assert warc.normalise(str(raw), str(tmp_path / "b.warc.gz")) == 5
    assert gzip.decompress((tmp_path / "b.warc.gz").read_bytes()) == b"".join(records)
    back = list(warc.read_indexed(str(tmp_path / "b.warc.gz")))
    assert [len(p) for _, p in back] == [1000, 0, 3000, 0, 5000]


def _labelled(spark, n=400):
    rng = np.random.default_rng(8)
    rows, labels = [], []
    for k in range(n):
        bad = k % 4 == 0
        words = [f"n{int(300 * rng.random() ** 2)}" for _ in range(40)] + ([f"foul{rng.integers(5)}" for _ in range(2)] if bad else [])
        rows.append((k, " ".join(words), "en", "a"))
        labels.append((k, int(bad), "x"))
    return frame(spark, rows), spark.createDataFrame(labels, "doc_id long, toxic int, text string")


def test_toxicity(spark, odd, empty):
    docs, labels = _labelled(spark)
    got = toxicity.score_toxicity(docs, labels).join(labels.select("doc_id", "toxic"), "doc_id").where("held_out").collect()
    assert len(got) > 40 and sum(r["predicted"] == r["toxic"] for r in got) >= 0.97 * len(got)
    assert {r["doc_id"] for r in toxicity.keep_clean(docs, labels).where("doc_id % 4 = 0").collect()} <= {r["doc_id"] for r in got} | set(range(400))
    out = toxicity.score_toxicity(odd, labels).collect()
    assert len(out) == len(ODD) and all(0 <= r["score"] <= 1 for r in out)
    assert toxicity.score_toxicity(empty, labels).count() == 0
    assert {r["score"] for r in toxicity.score_toxicity(odd, labels.limit(0)).collect()} == {0.0}


def test_block_max_neighbours_are_exact(spark, monkeypatch):
    monkeypatch.setattr(toxicity, "DENSE", 6)
    docs, labels = _labelled(spark, 900)
    index = toxicity.learn(docs, labels)
    rng = np.random.default_rng(9)
    m = len(index.features)
    full = np.zeros((index.blocks * toxicity.BLOCK, m))
    full[:, index.column >= 0] = index.dense.T
    assert (index.column >= 0).any() and (index.column < 0).any()
    for f in range(m):
        for e in range(index.first[f], index.first[f + 1]):
            lo, hi = index.begin[e], index.begin[e + 1]
            full[index.block[e] * toxicity.BLOCK + index.rows[lo:hi], f] = index.weights[lo:hi]
            assert index.most[e] == index.weights[lo:hi].max()
    assert np.allclose((full[: len(index.ids)] ** 2).sum(axis=1), 1, rtol=1e-5)
    some = [np.sort(rng.choice(m, min(m, 4), replace=False)) for _ in range(40)]
    weights = [w / np.sqrt((w**2).sum()) for w in rng.random((40, min(m, 4)))]
    found = index.nearest(np.repeat(np.arange(40), [len(c) for c in some]), np.concatenate(some), np.concatenate(weights), 40)
    for cols, w, (row, cosine) in zip(some, weights, found):
        want = full[:, cols] @ w
        assert np.allclose(cosine, np.sort(want)[::-1][: len(cosine)], atol=1e-6) and np.allclose(want[row], cosine, atol=1e-6)


def test_language_id(spark, odd, empty):
    rng = np.random.default_rng(10)
    stems = {"en": ["the", "ing", "tion", "and"], "de": ["sch", "ung", "keit", "der"], "fr": ["eaux", "ment", "ère", "oui"]}
    rows = [(k, " ".join("".join(rng.choice(stems[lang], 2)) for _ in range(30)), lang, "a") for k, lang in enumerate(list(stems) * 80)]
    docs = frame(spark, rows)
    got = langid.identify(docs).join(docs.select("doc_id", F.col("lang").alias("want")), "doc_id").where("held_out").collect()
    assert len(got) > 40 and all(r["lang_pred"] == r["want"] for r in got)
    out = {(r["doc_id"]): r for r in langid.identify(odd).collect()}
    assert all(out[k]["lang_pred"] == "und" for k in (1, 2, 3, 13)) and out[4]["lang_pred"] != "und"
    assert langid.identify(empty).count() == 0
    assert {r["lang_pred"] for r in langid.identify(docs.withColumn("lang", F.lit(None).cast("string"))).collect()} == {"und"}
    assert langid.keep_identified(docs).count() == len(rows)


def test_language_id_is_naive_bayes(spark, monkeypatch):
    """Predictions against a plain loop over n-grams with exact counts (no two n-grams of the fixture share a slot)."""
    rng = np.random.default_rng(13)
    rows = [(k, " ".join("".join(rng.choice(list("abcdé" if k % 2 else "cdefü"), rng.integers(1, 6))) for _ in range(int(rng.integers(1, 6)))), "xy"[k % 2], "a") for k in range(240)]
    fold = lambda byte: byte if byte >= 128 or 97 <= byte <= 122 else 32
    grams = lambda t, n: [tuple(map(fold, t.encode()[k : k + n])) for k in range(len(t.encode()) - n + 1)]
    keep = lambda g: g[:2] != (32, 32)
    counts = {(lang, n): Counter() for lang in "xy" for n in (2, 3)}
    docs = Counter()
    for i, t, lang, _ in rows:
        if zlib.crc32(str(i).encode()) % 3 != 1:
            docs[lang] += 1
            for n in (2, 3):
                counts[lang, n].update(g for g in grams(t, n) if keep(g))

    def posterior(t, lang):
        out = math.log(docs[lang] / sum(docs.values()))
        for n in (2, 3):
            total = sum(counts[lang, n].values()) + 0.5 * langid.SLOTS
            out += sum(math.log((counts[lang, n][g] + 0.5) / total) for g in grams(t, n) if keep(g))
        return out

    for window in (1 << 20, 7):
        monkeypatch.setattr(langid, "WINDOW", window)
        raw, off = kernels.text_bytes(frame(spark, rows).toArrow().column("text").combine_chunks())
        langs, prior, logs = langid.train(frame(spark, rows))
        total, n = langid._likelihoods(raw, off, logs)
        assert langs == ["x", "y"] and np.allclose(prior + total, [[posterior(t, lang) for lang in langs] for _, t, *_ in rows], atol=1e-6)
        assert n.tolist() == [sum(keep(g) for m in (2, 3) for g in grams(t, m)) for _, t, *_ in rows]
    got = {r["doc_id"]: r["lang_pred"] for r in langid.identify(frame(spark, rows)).collect()}
    assert all(got[i] == max("xy", key=lambda lang: posterior(t, lang)) for i, t, *_ in rows)


def test_nearest_neighbours(spark):
    rng = np.random.default_rng(11)
    x = rng.normal(size=(3000, 16))
    x[5] = x[6] = x[100]
    rows = [(k, v.tolist(), 1) for k, v in enumerate(x)]
    rows += [(9000, None, 1), (9100, [0.0] * 16, 1), (9200, [float("nan")] + [1.0] * 15, 1), (9300, [None] + [1.0] * 15, 1), (9400, [1.0] * 3, 1), (None, [1.0] * 16, 1), (100, x[100].tolist(), 1)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>, leaf int")
    got = ann.search(df, F.col("vec_id") % 100 == 0).collect()
    hit = 0
    for q in range(0, 3000, 100):
        d = np.sqrt(((x - x[q]) ** 2).sum(1))
        d[q] = np.inf
        best = np.lexsort((np.arange(3000), d))[:10]
        mine = sorted((r for r in got if r["query_id"] == q), key=lambda r: r["rank"])
        assert [r["rank"] for r in mine] == list(range(1, 11)) and np.allclose([r["score"] for r in mine], d[[r["vec_id"] for r in mine]], rtol=1e-12)
        assert all((a["score"], a["vec_id"]) < (b["score"], b["vec_id"]) for a, b in zip(mine, mine[1:]))
        hit += len(set(best) & {r["vec_id"] for r in mine})
    assert hit >= 0.9 * 300 and {r["query_id"] for r in got} == set(range(0, 3000, 100))
    few = ann.search(df.where("vec_id IN (100, 5, 6)"), F.col("vec_id") % 100 == 0).orderBy("rank").collect()
    assert [r["vec_id"] for r in few] == [5, 6]
    assert ann.search(df.limit(0), F.lit(True)).count() == 0


def test_neighbours_of_many_leaves_meet_few_rows(spark, monkeypatch):
    rng = np.random.default_rng(12)
    x = rng.normal(size=(6000, 32))
    x[40:2040] = x[40]  # a leaf of copies larger than a block
    df = spark.createDataFrame([(k, v.tolist()) for k, v in enumerate(x)], "vec_id long, embedding array<double>")
    real, made = ann.grouped_arrow_map, []

    def counted(*args):
        found = real(*args)
        made.append(found.count())
        return found

    monkeypatch.setattr(ann, "grouped_arrow_map", counted)
    got = ann.search(df, F.col("vec_id") % 100 == 0, recall=1.0).collect()  # all queries calibrate, so none of their neighbours is missed
    want = []
    for q in range(0, 6000, 100):
        d = np.sqrt(((x - x[q]) ** 2).sum(1))
        d[q] = np.inf
        want += [(q, n + 1, int(row)) for n, row in enumerate(np.lexsort((np.arange(6000), d))[:10])]
    assert sorted((r["query_id"], r["rank"], r["vec_id"]) for r in got) == want
    assert got[0]["leaves"] > 40 and sum(made) <= 60 * 10 * 20, (got[0]["leaves"], made)


def test_pipeline_stages(spark):
    corpus_pipeline = pytest.importorskip("corpus_pipeline")
    sf = "/root/testdata/sf0.001"
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    rows, labels = docs.collect(), spark.read.parquet(f"{sf}/labels.parquet")
    scored = {r["doc_id"]: r["predicted"] for r in toxicity.score_toxicity(docs, labels).collect()}
    clean = corpus_pipeline.drop_toxic(spark, docs, sf)
    assert {r["doc_id"] for r in clean.collect()} == {i for i, p in scored.items() if not p} and clean.columns == docs.columns
    once = corpus_pipeline.drop_near_duplicates(spark, docs, sf)
    want = {c for _, _, c in brute_components([(r["doc_id"], r["text"]) for r in rows], 5, 80)}
    assert {r["doc_id"] for r in once.collect()} == want
    assert corpus_pipeline.mix(spark, docs, sf).count() == len(rows)
    assert [len(corpus_pipeline.STAGES), corpus_pipeline.ORACLE_SQL] == [5, None]


def test_packs_follow_the_mix(spark):
    corpus_pipeline = pytest.importorskip("corpus_pipeline")
    rng = np.random.default_rng(8)
    rows = [(k, " ".join(["word"] * int(rng.integers(300, 1500))), "en", "hot" if k % 10 else "cold") for k in range(1500)]
    docs = frame(spark, rows)
    mixed = corpus_pipeline.mix(spark, docs, "")
    source = {r[0]: r[3] for r in rows}
    place = {r["doc_id"]: r["mix_place"] for r in mixed.collect()}
    for packed, least in ((corpus_pipeline.pack(spark, mixed, "").collect(), 0.3), (packing.pack_in_order(mixed, vocabulary_path(), "mix_place", window=100).collect(), 0.98)):
        assert Counter(r["doc_id"] for r in packed) == Counter(source.keys())
        seqs = defaultdict(list)
        for r in packed:
            seqs[r["sequence_id"]].append((r["offset"], r["length"]))
        assert sorted(seqs) == list(range(len(seqs)))
        for parts in seqs.values():
            parts.sort()
            assert parts[0][0] == 0 and all(a + n == b for (a, n), (b, _) in zip(parts, parts[1:])) and sum(n for _, n in parts) <= 4096
        x = np.array([[r["sequence_id"], place[r["doc_id"]]] for r in packed], float)
        assert np.corrcoef(x.T)[0, 1] > least
    # "cold" has a tenth of the rows and a quarter of the mix until it ends
    early = [source[r["doc_id"]] == "cold" for r in packed if place[r["doc_id"]] < 600 and r["sequence_id"] < len(seqs) // 3]
    assert abs(np.mean(early) - 0.25) < 0.06
