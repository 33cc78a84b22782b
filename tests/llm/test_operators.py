"""Each operator against brute force, an exact round trip or held-out accuracy, and on awkward tables."""

import re
import zlib
from collections import Counter, defaultdict

import numpy as np
import pytest
from pyspark.sql import functions as F

from spanjoin.llm import decontaminate, language_id, line_dedup, packing, pairwise_quality, quality_rules, sharding, simhash, tokens, url_filter

DOCS = "doc_id long, text string, lang string, source string, n_chars long"
LONG = "one very long text with many words " * 3000
ODD = [
    (1, None, None, None, None), (2, "", "en", "s", 0), (3, "   \n\n\t", "en", "s", 6), (4, LONG, "en", "s", len(LONG)), (5, "same text here for all of us", "en", "s", 28),
    (6, "same text here for all of us", "fr", None, 28), (6, "same text here for all of us", "fr", None, 28), (7, "Ünïcode ΣΑΣ ½ \u0000x 中文 <|endoftext|> 'll", "de", "t", 9), (8, "one", None, "t", 3),
]


@pytest.fixture(scope="module")
def odd(spark):
    frame = spark.createDataFrame(ODD, DOCS)
    for name in ("shard", "kept", "size", "rank", "fp", "line", "band", "queue", "part", "tokens", "_head", "_rows", "_doc", "_version", "_lost", "_row", "_at", "_id", "key", "item_id", "_fence_symbol_share", "n_words"):
        frame = frame.withColumn(name, F.lit("clash"))
    return frame


@pytest.fixture(scope="module")
def docs(spark, sf):
    return spark.read.parquet(f"{sf}/documents.parquet")


@pytest.fixture(scope="module")
def library():
    from tokenizers import Tokenizer

    return Tokenizer.from_file(tokens.vocabulary_path(tokens.VOCABULARY))


def words(text):
    return re.findall("[^\x20\x09-\x0d]+", text or "")


# --- 1 ---


def test_globs_against_regular_expressions():
    import random

    rng = random.Random(3)
    for _ in range(60):
        globs = ["".join(rng.choice(["a", "b", "/", "*", "**", "?", "."]) for _ in range(rng.randint(0, 9))) for _ in range(30)]
        texts = ["".join(rng.choice("ab/.") for _ in range(rng.randint(0, 12))) for _ in range(40)] + ["é/中"]
        got = url_filter.GlobAutomaton(globs).match(texts)
        for j, g in enumerate(globs):
            parts = re.findall(r"\*\*|.", g)
            pattern = re.compile("".join({"**": "(?:.|\n)*", "*": "[^/]*", "?": "[^/]"}.get(p, re.escape(p)) for p in parts))
            # Adjacent stars join to the wider one.
            pattern = re.compile(re.sub(r"(?:\[\^/\]\*)*\(\?:\.\|\n\)\*(?:\[\^/\]\*)*", "(?:.|\n)*", pattern.pattern))
            assert [bool(pattern.fullmatch(t)) for t in texts] == got[:, j].tolist(), g


def test_url_rules(spark):
    urls = [None, "", "no scheme", "http://EXAMPLE.org/es/x?y", "https://a.example.org/en/12#t", "http://a.org", "http://a.org/", "x://b.com/fr/", "x://com/de/q", "http://evil.net/example.org/es/", "http://notorg/"]
    frame = spark.createDataFrame([(i, u) for i, u in enumerate(urls)], "page_id long, url string").withColumn("rule", F.lit("clash"))
    got = {r["page_id"]: (r["host"], r["path"], r["rule"], r["verdict"]) for r in url_filter.judge_urls(frame).collect()}
    assert got[0] == got[1] == got[2] == ("", "", None, "allow")
    assert got[3] == ("example.org", "/es/x", "example.org/es/", "block") and got[4][2:] == ("example.org/en/1", "block")
    assert got[5][1:] == ("", None, "allow") and got[6][2] == "org/" and got[7][2] == "com/fr/" and got[8][2:] == ("com/de/", "block")
    assert got[9][2] is None and got[10][2] is None
    assert url_filter.judge_urls(frame.limit(0)).count() == 0


# --- 2 ---


def test_hilbert_curve_is_a_walk():
    for dims, bits in ((2, 3), (3, 2)):
        cells = np.stack(np.meshgrid(*[np.arange(1 << bits)] * dims, indexing="ij"), axis=-1).reshape(-1, dims)
        place = sharding.hilbert_index(cells, bits)
        assert sorted(place) == list(range(len(cells)))
        assert (np.abs(np.diff(cells[np.argsort(place)], axis=0)).sum(axis=1) == 1).all()


def test_shards(docs, odd):
    for frame in (docs, odd):
        rows = sharding.shard_documents(frame).collect()
        assert Counter(r["doc_id"] for r in rows) == Counter(r["doc_id"] for r in frame.select("doc_id").collect())
        by = defaultdict(list)
        for r in rows:
            by[r["shard"]].append(r["slot"])
        counts = [len(by[s]) for s in range(16)]
        assert max(counts) - min(counts) <= 1 and all(sorted(v) == list(range(len(v))) for v in by.values())
    sizes = {r["doc_id"]: (r["size"], r["text_crc32"]) for r in sharding.shard_documents(odd).collect()}
    assert sizes[1] == (1, 0) and sizes[4] == (len(LONG) + 1, zlib.crc32(LONG.encode()))
    assert sharding.shard_documents(docs.limit(0)).count() == 0


def test_shards_follow_the_curve(docs):
    """The order of shards and slots is that of a plain sort by Hilbert index, checksum and id."""
    bits = 6
    cells = docs.select("doc_id", "text", sharding.category_cell(F.col("lang"), bits), sharding.category_cell(F.col("source"), bits), sharding.measure_cell(F.octet_length("text") + 1, bits)).collect()
    places = sharding.hilbert_index(np.array([[r[2], r[3], r[4]] for r in cells], np.int64), bits)
    wanted = [r[0] for _, r in sorted(zip(places, cells, strict=True), key=lambda x: (x[0], zlib.crc32(x[1][1].encode()), x[1][0]))]
    got = sorted(sharding.shard_documents(docs).collect(), key=lambda r: (r["shard"], r["slot"]))
    assert [r["doc_id"] for r in got] == wanted and [r["curve"] for r in got] == sorted(places.tolist())


def test_shard_files_are_whole_and_pruned(spark, docs, odd, tmp_path):
    for name, frame in (("docs", docs), ("odd", odd), ("none", docs.limit(0))):
        path = f"{tmp_path}/{name}"
        sharding.write_shards(frame, path)
        back = sharding.read_shards(spark, path)
        assert back.columns == frame.columns and Counter(map(tuple, back.collect())) == Counter(map(tuple, frame.collect()))
    path, rows = f"{tmp_path}/docs", docs.collect()
    skipped = 0
    for lang, source, size in [(r["lang"], r["source"], None) for r in rows[:12]] + [("en", None, None), (None, "src1", (0, 400)), (None, None, (3000, 10**9)), ("none", None, None)]:
        wanted = [tuple(r) for r in rows if lang in (None, r["lang"]) and source in (None, r["source"]) and (size is None or size[0] <= len((r["text"] or "").encode()) + 1 <= size[1])]
        found = sharding.read_shards(spark, path, lang, source, size)
        assert Counter(map(tuple, found.collect())) == Counter(wanted)
        shards = sharding.shards_within(spark, path, lang, source, size)
        skipped += 16 - len(shards)
        read = found.select(F.input_file_name().alias("f")).distinct().collect()
        assert {int(r["f"].split("shard=")[1].split("/")[0]) for r in read} <= set(shards)
    assert skipped > 5 * 16


# --- 3, 4 ---


def test_ids_are_the_librarys(library):
    import random

    rng, pieces = random.Random(1), tokens.WordPieces()
    alphabet = list("aé'sSTtÉ09.,!?²½Σσςİıß\x1c\x85\u3000\u00a0\n\t 中´’̈<|") + ["<|endoftext|>", "<|startoftext|>", "'ll", "'RE", " "]
    for _ in range(1500):
        text = "".join(rng.choice(alphabet) for _ in range(rng.randint(0, 40)))
        assert np.frombuffer(pieces.ids([text])[0], pieces.id_type).tolist() == library.encode(text, add_special_tokens=False).ids, repr(text)


def test_ids_of_batches_are_the_librarys(library, monkeypatch):
    import random

    rng, pieces = random.Random(2), tokens.WordPieces()
    alphabet = list("aé'sSTtÉ09.,!?²½Σσςİıß\x1c\x85\u3000\u00a0\n\t 中´’̈<|\x1d\x0b\x0c\u200b\u180e\ufeff") + ["<|endoftext|>", "<|startoftext|>", "'ll", "'RE", " ", "  "]
    monkeypatch.setattr(tokens, "SEGMENT_CHARS", 30)
    monkeypatch.setattr(tokens, "MEMO_ENTRIES", 400)
    for _ in range(60):
        texts = ["".join(rng.choice(alphabet) for _ in range(rng.randint(0, 40))) for _ in range(20)]
        got, counts = pieces.batch_ids(texts, packing.END_ID)
        wanted = [[*library.encode(t, add_special_tokens=False).ids, packing.END_ID] for t in texts]
        assert counts.tolist() == [len(w) for w in wanted] and got.tolist() == [i for w in wanted for i in w]
    assert [len(x) for x in pieces.batch_ids([], 2)] == [0, 0]


def test_segments_join_to_the_text():
    text = "word " * 100 + "x" * 50 + " tail\nend"
    assert "".join(tokens.segments(text, 20)) == text and max(map(len, tokens.segments(text, 20))) <= 70


def test_token_counts(docs, odd, library, monkeypatch):
    for frame in (docs, odd):
        monkeypatch.setattr(tokens, "GROUP_CHUNKS", 2)
        got = Counter(tuple(r) for r in tokens.count_tokens(frame, chunk_bytes=50_000).collect())
        wanted = Counter()
        for r in frame.select("doc_id", "text").collect():
            text = r["text"] or ""
            n = len(library.encode(text, add_special_tokens=False).ids)
            wanted[(r["doc_id"], len(text.encode()), n, n > 2048)] += 1
        assert got == wanted
    assert tokens.count_tokens(docs.limit(0)).count() == 0


def packed(frame, library, **options):
    pieces = packing.pack(frame, **options).collect()
    texts = defaultdict(list)
    for r in frame.select("doc_id", "text").collect():
        texts[r["doc_id"]].append(np.array(library.encode(r["text"] or "", add_special_tokens=False).ids + [packing.END_ID], "<u4"))
    at = Counter()
    for p in pieces:
        ids = texts[p["doc_id"]][0]
        assert p["doc_tokens"] == len(ids) and zlib.crc32(ids[p["start"] : p["start"] + p["length"]].tobytes()) == p["ids_crc32"]
        at[p["doc_id"]] += p["length"]
    assert at == Counter({d: sum(map(len, t)) for d, t in texts.items()})
    sequences = defaultdict(list)
    for p in pieces:
        sequences[p["sequence_id"]].append((p["offset"], p["length"]))
    assert sorted(sequences) == list(range(len(sequences)))
    for s, parts in sequences.items():
        end = 0
        for offset, length in sorted(parts):
            assert offset == end
            end += length
        assert end == options.get("window", 4096) or s == len(sequences) - 1
    return pieces


def test_packing(docs, odd, library):
    packed(odd, library)
    packed(docs, library, window=1024, segment=256, part_tokens=30_000)
    assert packing.pack(docs.limit(0)).count() == 0


def test_mixture_follows_the_targets(docs, library):
    """While a queue has documents its share of every stretch stays within a segment of the target."""
    pieces = packed(docs, library, window=1024, segment=128, part_tokens=10**9)
    total = sum(p["length"] for p in pieces)
    share = Counter()
    for p in pieces:
        share[p["queue"]] += p["length"] / total
    got = Counter()
    for p in sorted(pieces, key=lambda p: p["sequence_id"] * 1024 + p["offset"]):
        got[p["queue"]] += p["length"]
        done = sum(got.values())
        if done % 4096 < 128:
            assert all(abs(got[q] - share[q] * done) <= 1024 + 128 for q in share)


def test_every_window_has_the_mixture(docs, library):
    """Each window, not only their sum, holds every source that waits, within two segments of its share."""
    window, segment = 1024, 8
    pieces = packed(docs, library, window=window, segment=segment, part_tokens=25_000)
    total, windows = Counter(), defaultdict(Counter)
    for p in pieces:
        total[p["queue"]] += p["length"]
        windows[p["sequence_id"]][p["queue"]] += p["length"]
    whole = sum(total.values())
    for k in range(int(0.97 * whole) // window):
        assert all(abs(windows[k][q] - window * n / whole) <= 2 * segment + 1 for q, n in total.items()), k


def mixture_errors(pieces, due, window):
    """Largest distance of any source from what it is due, over the ends of all windows."""
    got, worst = Counter(), 0.0
    for n, p in enumerate(sorted(pieces, key=lambda p: (p["sequence_id"], p["offset"]))):
        got[p["source"]] += p["length"]
        if (p["offset"] + p["length"]) == window:
            worst = max(worst, *(abs(got[s] - x) for s, x in due(sum(got.values())).items()))
    return worst


def test_mixture_holds_over_many_partitions(spark, docs, library):
    """Every window of every packing partition is on target, with a document that spans many partitions."""
    giant = docs.limit(1).select(F.lit(10**6).alias("doc_id"), F.lit("giant words of one text " * 20_000).alias("text"), "lang", F.lit("src0").alias("source"), "n_chars")
    frame = docs.unionByName(giant)
    source = {r["doc_id"]: r["source"] for r in frame.select("doc_id", "source").collect()}
    for targets in (None, {"src1": 0.5, "src2": 0.2}, {"src1": 0.6, "src2": 0.4}):
        pieces = [p.asDict() | {"source": source[p["doc_id"]]} for p in packing.sequences(frame, window=1024, segment=128, part_tokens=20_000, targets=targets).collect()]
        totals = Counter()
        for p in pieces:
            totals[p["source"]] += p["length"]
        whole = sum(totals.values())
        assert whole > 10 * 20_000 and len({p["queue"] for p in pieces}) == len(totals)
        left = 1 - sum((targets or {}).values())
        others = sum(n for s, n in totals.items() if s not in (targets or {}))
        shares = {s: targets[s] if targets and s in targets else left * n / others for s, n in totals.items()}

        def due(done, totals=totals, shares=shares):
            """What a fluid scheduler has served: the waiting sources share each step by weight."""
            out, waiting = dict.fromkeys(totals, 0.0), {s for s in totals if shares[s] > 1e-9}
            while done > 1e-6:
                waiting = {s for s in waiting if totals[s] - out[s] > 1e-6} or {s for s in totals if totals[s] - out[s] > 1e-6}
                if not waiting:
                    break
                weights = {s: shares[s] if shares[s] > 1e-9 else totals[s] for s in waiting}
                step = min(done / sum(weights.values()), *((totals[s] - out[s]) / weights[s] for s in waiting), np.inf)
                for s in waiting:
                    out[s] += step * weights[s]
                done -= step * sum(weights.values())
            return out

        assert mixture_errors(pieces, due, 1024) <= 1024 + 128


def test_every_source_has_its_queue(spark):
    frame = spark.createDataFrame([(i, f"words of text {i}", "en", f"source {i % 400}", 20) for i in range(1200)], DOCS)
    queues = defaultdict(set)
    for p in packing.sequences(frame, part_tokens=3_000).collect():
        queues[p["queue"]].add(p["doc_id"] % 400)
    assert len(queues) == 400 and all(len(x) == 1 for x in queues.values())


def test_sequences_hold_the_ids(docs, odd, library):
    """The ids that come out are the ids of all texts: pieces join to documents, offsets to whole windows."""
    for frame, options in ((odd, {}), (docs, {"window": 1024, "segment": 256, "part_tokens": 30_000})):
        texts = Counter()
        for r in frame.select("doc_id", "text").collect():
            texts[r["doc_id"], np.array([*library.encode(r["text"] or "", add_special_tokens=False).ids, packing.END_ID], "<u4").tobytes()] += 1
        whole, filled = defaultdict(list), Counter()
        for p in packing.sequences(frame, **options).collect():
            assert len(p["ids"]) == 4 * p["length"]
            whole[p["doc_id"]].append((p["start"], bytes(p["ids"])))
            filled[p["sequence_id"]] += p["length"]
        for d in whole:
            mine = [ids for (doc, ids), n in texts.items() if doc == d for _ in range(n)]
            assert sorted(whole[d])[0][0] == 0 and sum(len(x) for _, x in whole[d]) == sum(map(len, mine))
            if len(mine) == 1:
                assert b"".join(x for _, x in sorted(whole[d])) == mine[0]
        assert {d for d, _ in texts} == whole.keys()
        assert all(n == options.get("window", 4096) for s, n in filled.items() if s < max(filled))


def test_round_robin_carries_credit():
    queue, sizes = np.array([0] * 50 + [1] * 50), np.full(100, 30)
    share = np.array([0.75, 0.25])
    first = [int(queue[d]) for d, _, _ in packing.round_robin(queue, sizes, share, np.zeros(2), 100, 1000)][:40]
    assert abs(first.count(0) / 40 - 0.75) < 0.06
    carried = [int(queue[d]) for d, _, _ in packing.round_robin(queue, sizes, share, np.array([-300.0, 0.0]), 100, 1000)][:8]
    assert carried.count(1) > carried.count(0) - 4


# --- 5 ---


def brute_classes(prints):
    ids = sorted(prints)
    root = {i: i for i in ids}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for n, a in enumerate(ids):
        for b in ids[:n]:
            if (prints[a] ^ prints[b]).bit_count() <= simhash.MAX_BITS:
                x, y = sorted((find(a), find(b)))
                root[y] = x
    return {i: find(i) for i in ids}


def plain_print(text):
    from xxhash import xxh64_intdigest

    w = words(re.sub("[A-Z]", lambda m: m[0].lower(), text or ""))
    shingles = [" ".join(w[i : i + 4]) for i in range(max(1, len(w) - 3))] if w else []
    hashes = [xxh64_intdigest(s.encode(), 42) for s in shingles]
    return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hashes) > len(hashes))


def test_fingerprints_and_classes(docs, odd):
    for frame in (docs, odd):
        texts = {r["doc_id"]: r["text"] for r in frame.collect()}
        got = {r["doc_id"]: r for r in simhash.simhash_classes(frame).collect()}
        prints = {i: plain_print(t) for i, t in texts.items()}
        assert {i: int(r["fingerprint"], 16) for i, r in got.items()} == prints and all(len(r["fingerprint"]) == 16 for r in got.values())
        assert {i: r["component_id"] for i, r in got.items()} == brute_classes(prints)
    assert simhash.simhash_classes(docs.limit(0)).count() == 0


def test_links_within_four_bits(spark):
    """Chains, dense balls above the short-run bound, and exact distances 4 and 5."""
    rng = np.random.default_rng(2)
    base = [int(x) for x in rng.integers(0, 1 << 63, 40)]
    prints = {i: b for i, b in enumerate(base)}
    for i, b in enumerate(base[:20]):
        for far in (4, 5):
            prints[len(prints)] = b ^ sum(1 << int(k) for k in rng.choice(63, far, replace=False))
    centre = base[39]
    for i in range(60):
        prints[len(prints)] = centre ^ (1 << (i % 60)) ^ (1 << ((i * 7 + 3) % 60))
    frame = spark.createDataFrame([(v, k) for k, v in prints.items()], "fp long, id long").dropDuplicates(["fp"])
    kept = {r["id"]: r["fp"] for r in frame.collect()}
    from spanjoin.plans.components import components

    got = {r["node"]: r["component"] for r in components(simhash.near_links(frame)).collect()}
    assert {i: got.get(i, i) for i in kept} == brute_classes(kept)


def test_long_runs_by_parts(monkeypatch):
    """Runs taken apart by equal parts give the same classes as all pairs."""
    rng = np.random.default_rng(3)
    centres = rng.integers(0, 1 << 63, 60).astype(np.uint64)
    prints = np.unique(np.concatenate([centres ^ np.uint64(sum(1 << int(b) for b in rng.choice(64, int(rng.integers(0, 5)), replace=False))) for _ in range(20)]))
    ids, keys = np.arange(len(prints)), np.zeros(len(prints), np.int64)

    def classes(links):
        root = list(range(len(prints)))

        def find(x):
            while root[x] != x:
                x = root[x]
            return x

        for a, b in zip(*links, strict=True):
            root[find(int(a))] = find(int(b))
        out = defaultdict(set)
        for i in range(len(prints)):
            out[find(i)].add(i)
        return sorted(map(sorted, out.values()))

    monkeypatch.setattr(simhash, "_LONG_RUN", 10**9)
    plain = classes(simhash._linked(keys, prints, ids))
    monkeypatch.setattr(simhash, "_LONG_RUN", 100)
    assert classes(simhash._linked(keys, prints, ids)) == plain and len(plain) < len(prints)


def test_prints_that_many_rows_share(spark, monkeypatch):
    from spanjoin.plans import skew

    rows = [(i, None if i % 3 else f"some words that number {i} has alone", "en", "s", 1) for i in range(300)] + [(None, "some words that no id has", "en", "s", 1)]
    frame = spark.createDataFrame(rows, DOCS)
    plain = Counter(map(tuple, simhash.simhash_classes(frame).collect()))
    monkeypatch.setattr(skew.join_counted, "__defaults__", (20, 10))
    assert Counter(map(tuple, simhash.simhash_classes(frame).collect())) == plain
    assert (None, f"{plain_print(rows[-1][1]):016x}", None) in plain and len(plain) == 301


def test_one_of_each_class_stays(odd):
    kept = simhash.keep_first_of_class(odd)
    assert kept.columns == odd.columns
    assert sorted(r["doc_id"] for r in kept.collect()) == [1, 4, 5, 7, 8]


# --- 6 ---


def plain_counts(text):
    text = text or ""
    w = words(text)
    seen = defaultdict(list)
    for i in range(len(w) - 7):
        seen[tuple(w[i : i + 8])].append(i)
    repeated = {p + k for places in seen.values() if len(places) > 1 for p in places for k in range(8)}
    lines = [x for x in text.split("\n") if words(x)]
    failed = len(w) < 20 or 100 * len(repeated) > 30 * len(w)
    return len(w), sum(map(len, w)), sum(text.count(c) for c in "#*$%&|<>"), len(lines) - len(set(lines)), len(repeated), failed


def test_base_rules(docs, odd):
    for frame in (docs, odd):
        texts = {r["doc_id"]: r["text"] for r in frame.collect()}
        rows = quality_rules.judge_quality(frame).collect()
        assert len(rows) == frame.count()
        for r in rows:
            assert (r["n_words"], r["word_chars"], r["n_symbols"], r["n_dup_lines"], r["n_repeat_words"], r["base_failed"]) == plain_counts(texts[r["doc_id"]])
            assert not (r["base_failed"] and r["kept"])
    assert quality_rules.judge_quality(docs.limit(0)).count() == 0


def test_fences_separate_junk(docs, spark, sf):
    labels = {r["doc_id"]: r["quality"] for r in spark.read.parquet(f"{sf}/labels.parquet").collect()}
    rows = [r for r in quality_rules.judge_quality(docs).collect() if not r["base_failed"] and r["doc_id"] in labels]
    good, bad = [r["kept"] for r in rows if labels[r["doc_id"]] == 1], [r["kept"] for r in rows if labels[r["doc_id"]] == 0]
    assert np.mean(good) > 0.98 and (not bad or np.mean(bad) < 0.2)
    kept = quality_rules.keep_quality(docs)
    assert kept.columns == docs.columns and {r["doc_id"] for r in kept.collect()} == {r["doc_id"] for r in quality_rules.judge_quality(docs).where("kept").collect()}


def test_verdicts_by_exact_quantiles(docs):
    """Sketches of groups this small are exact, so are the verdicts: quartiles by rank, fences blended upwards."""
    from math import ceil

    rows = {r["doc_id"]: r.asDict() for r in quality_rules.judge_quality(docs).collect()}
    of = {r["doc_id"]: (r["lang"], r["source"]) for r in docs.collect()}

    def fence(members, metric, slack):
        values = sorted(rows[d][metric] for d in members)
        low, high = (values[max(0, ceil(q * len(values)) - 1)] for q in (0.25, 0.75))
        return ceil(100 * (high + quality_rules.SPREADS * (high - low) + slack) - 1e-9) / 100

    def blend(members, own, above):
        return (len(members) * own + quality_rules.EVEN_ROWS * above) / (len(members) + quality_rules.EVEN_ROWS)

    groups, langs = defaultdict(list), defaultdict(list)
    for d, (lang, source) in of.items():
        groups[lang, source].append(d)
        langs[lang].append(d)
    wrong = 0
    for (lang, _), members in groups.items():
        limits = {m: blend(members, fence(members, m, s), blend(langs[lang], fence(langs[lang], m, s), fence(of, m, s))) for m, s in quality_rules.FENCES.items()}
        for d in members:
            near = any(abs(rows[d][m] - limit) < 0.011 for m, limit in limits.items())
            wanted = not rows[d]["base_failed"] and all(rows[d][m] <= limit for m, limit in limits.items())
            wrong += not near and rows[d]["kept"] != wanted
    assert wrong == 0


def test_no_size_at_which_fences_jump(spark):
    """A group of 199 rows and one of 201 are judged nearly alike."""
    rng = np.random.default_rng(0)
    limits = []
    for n in (199, 201):
        rows = [(i, "en", "own" if i < n else "other", 20.0 if i < n else 5.0) for i in range(1000)]
        frame = spark.createDataFrame(rows, "doc_id long, lang string, source string, word_length double")
        for m in ("symbol_share", "shout_share", "dup_line_share"):
            frame = frame.withColumn(m, F.lit(float(rng.random() * 0)))
        limits.append(next(r["_fence_word_length"] for r in quality_rules.fences(frame).collect() if r["_source"] == "own"))
    assert abs(limits[0] - limits[1]) < 0.1


def test_main_path_has_no_python(docs):
    from spanjoin.measure.counters import plan_shape

    assert not {"MapInArrow", "ArrowEvalPython"} & set(plan_shape(quality_rules.judge_quality(docs)) + plan_shape(quality_rules.keep_quality(docs)))


# --- 7 ---


def test_quality_ranking_on_held_out_rows(spark, sf, docs):
    base = "/root/testdata/sf0.01"
    frame, labels = (spark.read.parquet(f"{base}/{n}.parquet") for n in ("documents", "labels"))
    rows = pairwise_quality.rank_quality(frame, labels).join(labels, "doc_id").where("held_out").collect()
    good, bad = [r["score"] for r in rows if r["quality"] == 1], [r["score"] for r in rows if r["quality"] == 0]
    assert np.mean([a > b for a in good for b in bad]) > 0.97
    assert np.mean([r["predicted"] == r["quality"] for r in rows]) > 0.95
    assert all(zlib.crc32(str(r["doc_id"]).encode()) % 5 == 0 for r in rows)


def test_ranking_of_odd_rows(spark, odd):
    labels = spark.createDataFrame([(4, 1, 0), (5, 0, 0), (5, 1, 0), (8, 0, 0)], "doc_id long, quality int, toxic int")
    assert pairwise_quality.rank_quality(odd.limit(0), labels).count() == 0
    for known in (labels, labels.limit(0)):
        rows = pairwise_quality.rank_quality(odd, known).collect()
        assert len(rows) == len(ODD) and all(0 <= r["score"] <= 1 and r["predicted"] == int(r["score"] >= 0.3) for r in rows)


# --- 8 ---


def plain_line_classes(texts):
    lines = {(d, n): x for d, t in texts.items() for n, x in enumerate((t or "").split("\n")) if x and not x.isspace()}
    sets = {}
    for x in set(lines.values()):
        low = x.lower()
        sets[x] = {low[i : i + line_dedup.WIDTH] for i in range(max(1, len(low) - line_dedup.WIDTH + 1))}
    names = sorted(sets)
    root = {x: x for x in names}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for n, a in enumerate(names):
        for b in names[:n]:
            small, large = sorted((len(sets[a]), len(sets[b])))
            if small >= line_dedup.JACCARD * large and len(sets[a] & sets[b]) >= line_dedup.JACCARD * len(sets[a] | sets[b]):
                root[find(a)] = find(b)
    head = {}
    for place in sorted(lines):
        head.setdefault(find(lines[place]), place)
    return {p: head[find(x)] for p, x in lines.items()}


def test_line_classes(docs):
    """Recall of the bands is measured: nearly every class of the brute force is found, none is invented."""
    texts = {r["doc_id"]: r["text"] for r in docs.limit(60).collect()}
    frame = docs.where(F.col("doc_id").isin(list(texts)))
    got = {(r["doc_id"], r["line_no"]): (r["class_doc"], r["class_line"]) for r in line_dedup.line_classes(frame).collect()}
    wanted = plain_line_classes(texts)
    assert got.keys() == wanted.keys()
    joined = [p for p in wanted if wanted[p] != p]
    assert joined and np.mean([got[p] == wanted[p] for p in joined]) > 0.97
    assert all(got[p] == p for p in wanted if wanted[p] == p and p not in wanted.values())


def test_bands_find_lines_at_the_threshold():
    """Recall over pairs just above a Jaccard of 0.8, by the same signatures and bands."""
    rng = np.random.default_rng(11)
    alphabet = list("abcdefghijklmnopqrstuvwxyz      ")
    pairs = []
    while len(pairs) < 400:
        a = "".join(rng.choice(alphabet, 300))
        cut = int(rng.integers(0, 40))
        b = a[cut:] + "".join(rng.choice(alphabet, int(rng.integers(0, 30))))
        x, y = line_dedup.shingle_sets([a, b])
        if 0.8 <= line_dedup.jaccard(x, y) < 0.86:
            pairs.append((a, b))
    left, right = (line_dedup.band_keys(line_dedup.signatures(list(x))) for x in zip(*pairs, strict=True))
    assert np.mean((left == right).any(axis=1)) > 0.99


def test_bands_travel_packed(monkeypatch):
    """A task sends few rows for many lines, and groups are the same whether a bucket fits or comes in pieces with heavy bands."""
    import pyarrow as pa

    rng = np.random.default_rng(8)
    same, near = "a line that stands here twice or more, once with other letters at its end ", "the near copy of one and the same line that only its number {} tells from the others of its kind"
    texts = [same + str(rng.integers(0, 40)) for _ in range(300)] + [near.format(i) for i in range(300)] + ["".join(rng.choice(list("abcdefgh "), 60)) for _ in range(1400)]
    keys = np.arange(len(texts), dtype=np.int64) * 31 - 9000
    sent = list(line_dedup._band(64)(iter([pa.RecordBatch.from_arrays([pa.array(keys), pa.array(texts)], names=["key", "line"])])))
    assert sum(b.num_rows for b in sent) <= line_dedup.BANDS * len(texts) / 100
    lines = defaultdict(set)
    for row, key in zip(line_dedup.band_keys(line_dedup.signatures(texts)).tolist(), keys.tolist(), strict=True):
        for band in row:
            lines[band].add(key)
    wanted = {frozenset(x) for x in lines.values() if len(x) > 1}
    assert any(len(x) > 100 for x in wanted)
    for held, pack in ((2_000_000, 256), (64, 4), (640, 16)):
        monkeypatch.setattr(line_dedup, "_RUN_ROWS", held)
        monkeypatch.setattr(line_dedup, "_PACK_ROWS", pack)
        sent = list(line_dedup._band(64)(iter([pa.RecordBatch.from_arrays([pa.array(keys), pa.array(texts)], names=["key", "line"])])))
        groups = defaultdict(set)
        for batch in line_dedup._groups(iter(pa.Table.from_batches(sent).sort_by("bucket").to_batches(max_chunksize=7))):
            for group, key in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                groups[group].add(key)
        assert {frozenset(x) for x in groups.values() if len(x) > 1} == wanted


def test_numbered_shingles_are_the_sets():
    texts = ["same old words stand here", "SAME old words stand here", "short", "", "aaaaaaaaaaaaaaaaaaaaaaaaaaaa", "words stand here, 中文 and 𝒳 and ÜÖ", "x" * 30 + " words stand"]
    for more in ([], ["the same few words " * 30_000]):
        numbers, count = line_dedup.shingle_numbers(texts + more)
        sets = line_dedup.shingle_sets(texts + more)
        assert count == len(np.unique(np.concatenate(sets)))
        for (a, x), (b, y) in zip(zip(numbers, sets, strict=True), zip(numbers[1:], sets[1:], strict=True)):
            assert len(set(a.tolist())) == len(a) == len(x) and len(np.intersect1d(a, b)) == len(np.intersect1d(x, y))


def test_long_lines_in_pieces(monkeypatch):
    from spanjoin.llm import codepoints

    rng = np.random.default_rng(6)
    texts = ["".join(rng.choice(list("abcde fghij"), n)) for n in (5, 9, 10, 700, 1500, 64, 65)]
    whole, sets = line_dedup.signatures(texts), line_dedup.shingle_sets(texts)
    words = codepoints.word_shingles(texts, 5)
    monkeypatch.setattr(line_dedup.slide, "__defaults__", (64,))
    monkeypatch.setattr(codepoints, "CHUNK_CHARS", 64)
    assert (line_dedup.signatures(texts) == whole).all()
    assert all((a == b).all() for a, b in zip(line_dedup.shingle_sets(texts), sets, strict=True))
    again = codepoints.word_shingles(texts, 5)
    assert (again.hashes == words.hashes).all() and (again.owner == words.owner).all()
    monkeypatch.setattr(codepoints, "WORD_CHARS", 40)
    run = "x" * 333 + " b c d e f"
    cut = codepoints.word_shingles([run], 5).hashes
    monkeypatch.setattr(codepoints, "CHUNK_CHARS", 10**6)
    assert (codepoints.word_shingles([run], 5).hashes == cut).all()


def test_many_lines_in_time(spark):
    import time

    frame = spark.createDataFrame([(1, "the same line of words again\n" * 100_000, "en", "s", 1)], DOCS)
    began = time.monotonic()
    assert line_dedup.drop_repeated_lines(frame).first()["text"] == "the same line of words again\n"
    assert time.monotonic() - began < 60


def test_large_groups_lose_no_link(spark, monkeypatch):
    """Blocks of a group, with classes that only lines outside the main one join."""
    rng = np.random.default_rng(7)
    base = "".join(rng.choice(list("abcdefghijklmnop "), 200))
    lines = []
    for i in range(60):
        at = int(rng.integers(0, 180))
        lines.append(base[:at] + f"{i:02d}" + base[at + 2 :])
    other = base[:60] + "".join(rng.choice(list("qrstuvwxyz"), 140))
    lines += [other[:at] + f"{at:03d}" + other[at + 3 :] for at in range(60, 190, 9)]
    monkeypatch.setattr(line_dedup, "BLOCK_LINES", 6)
    monkeypatch.setattr(line_dedup, "HEADS", 2)
    texts = dict(enumerate(lines))
    got = {(r["doc_id"], 0): (r["class_doc"], 0) for r in line_dedup.line_classes(spark.createDataFrame(list(texts.items()), "doc_id long, text string")).collect()}
    assert got == plain_line_classes(texts)


def test_like_lines_and_large_groups(spark, monkeypatch):
    line = "the quick brown fox jumps over the lazy dog while the {} sun goes down behind the far blue hills of the north"
    rows = [(i, f"unique opening number {i * 7919} of {i * 104729}\n" + line.format(f"w{i}")) for i in range(40)]
    monkeypatch.setattr(line_dedup, "BLOCK_LINES", 8)
    frame = spark.createDataFrame(rows, "doc_id long, text string")
    judged = line_dedup.line_classes(frame).collect()
    assert {(r["class_doc"], r["class_line"]) for r in judged if r["line_no"] == 1} == {(0, 1)}
    left = {r["doc_id"]: r["text"] for r in line_dedup.drop_repeated_lines(frame).collect()}
    assert left[0] == rows[0][1] and all("fox" not in left[i] for i in range(1, 40))


def test_lines_of_odd_rows(odd):
    out = {(r["doc_id"], i): r["text"] for i, r in enumerate(sorted(line_dedup.drop_repeated_lines(odd).collect(), key=lambda r: r["doc_id"]))}
    assert len(out) == len(ODD)
    texts = defaultdict(list)
    for (d, _), t in out.items():
        texts[d].append(t)
    assert texts[1] == [None] and texts[2] == [""] and texts[5] == ["same text here for all of us"] and texts[6] == ["", ""]
    assert line_dedup.drop_repeated_lines(odd).columns == odd.columns
    assert line_dedup.line_classes(odd.limit(0)).count() == 0


def test_signatures_estimate_jaccard():
    rng = np.random.default_rng(4)
    alphabet = list("abcdefghijklmnopqrstuvwxyz ")
    errors = []
    for _ in range(40):
        a = "".join(rng.choice(alphabet, 400))
        b = a[: int(rng.integers(250, 400))]
        sets = [{t[i : i + 9] for i in range(len(t) - 8)} for t in (a, b)]
        s = line_dedup.signatures([a, b])
        errors.append(np.mean(s[0] == s[1]) - len(sets[0] & sets[1]) / len(sets[0] | sets[1]))
    assert abs(np.mean(errors)) < 0.05


# --- 9 ---


def test_language_on_held_out_rows(spark):
    frame = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    rows = language_id.identify(frame).join(frame.select("doc_id", "lang"), "doc_id").where("held_out").collect()
    assert np.mean([r["lang"] == r["lang_pred"] for r in rows]) > 0.97
    assert all(zlib.crc32(str(r["doc_id"]).encode()) % 4 == 2 and 0 <= r["score"] <= 1 for r in rows)


def test_language_of_odd_rows(odd):
    got = defaultdict(set)
    for r in language_id.identify(odd).collect():
        got[r["doc_id"]].add((r["lang_pred"], r["score"]))
    assert got[1] == got[2] == got[3] == {("und", 0.0)} and len(got[6]) == 1


def test_every_language_is_learned(spark):
    """No language is left out, however many there are."""
    rng = np.random.default_rng(1)
    rows = []
    for k in range(70):
        letters = [chr(0x4E00 + 40 * k + j) for j in range(30)] + [" "]
        rows += [(len(rows) + i, "".join(rng.choice(letters, 120)), f"l{k:02d}", "s", 120) for i in range(6)]
    model = language_id.train(spark.createDataFrame(rows, DOCS))
    assert model.languages == [f"l{k:02d}" for k in range(70)]
    assert language_id.identify(spark.createDataFrame([], DOCS)).count() == 0


def test_tables_equal_the_convolution():
    rng = np.random.default_rng(0)
    net = language_id.fit(rng.integers(0, 256, (40, language_id.WINDOW)).astype(np.uint8), rng.integers(0, 2, 40), ["a", "b"], steps=3).tables()
    rows = rng.integers(0, 256, (5, language_id.WINDOW)).astype(np.uint8)
    pooled = [np.stack([sum(net.embedding[rows[:, o : language_id.WINDOW - w + 1 + o]] @ f[o] for o in range(w))])[0].max(axis=1) for w, f in zip(language_id.WIDTHS, net.filters, strict=True)]
    plain = language_id._softmax(np.maximum(np.concatenate(pooled, axis=1) + net.bias, 0) @ net.dense + net.offset)
    assert np.allclose(plain, net.probabilities(rows), atol=1e-5)


# --- 10 ---


def shingle_set(text):
    w = re.findall(r"[^\W_]+", (text or "").lower())
    return {tuple(w[i : i + 5]) for i in range(len(w) - 4)}


def test_contamination_equals_brute_force(spark):
    base = "/root/testdata/sf0.01"
    frame, items = (spark.read.parquet(f"{base}/{n}.parquet") for n in ("documents", "benchmark"))
    sets = {r["item_id"]: shingle_set(r["text"]) for r in items.collect()}
    wanted = set()
    for r in frame.collect():
        mine = shingle_set(r["text"])
        wanted |= {(r["doc_id"], i, len(s & mine), len(s)) for i, s in sets.items() if s and len(s & mine) >= 0.8 * len(s)}
    assert wanted and {tuple(r) for r in decontaminate.contaminated_pairs(frame, items).collect()} == wanted
    assert {tuple(r) for r in decontaminate.contaminated_pairs(frame, items, block_shingles=900).collect()} == wanted


def test_short_items_in_long_texts(spark, odd):
    item = "alpha beta gamma delta epsilon zeta eta theta iota kappa"
    filler = " ".join(f"word{i}" for i in range(30_000))
    rows = [(1, f"{filler} {item.upper()}! {filler}"), (2, filler), (3, None), (4, item), (5, "alpha beta gamma delta epsilon zeta eta nothing")]
    frame = spark.createDataFrame(rows, "doc_id long, text string").withColumn("shared", F.lit(1))
    items = spark.createDataFrame([(7, item), (8, "too short"), (9, None)], "item_id long, text string")
    assert {(r["doc_id"], r["item_id"]) for r in decontaminate.contaminated_pairs(frame, items).collect()} == {(1, 7), (4, 7)}
    clean = decontaminate.drop_contaminated(frame, items)
    assert clean.columns == frame.columns and sorted(r["doc_id"] for r in clean.collect()) == [2, 3, 5]
    assert decontaminate.drop_contaminated(odd, items.limit(0)).count() == len(ODD)
    assert decontaminate.contaminated_pairs(frame.limit(0), items).count() == 0


def test_odd_items(spark):
    """Null ids, items of few words, empty items, the same id twice, and an item larger than a block."""
    giant = " ".join(f"g{i}" for i in range(3000))
    rows = [(1, "here are Three Words in a text"), (2, f"begin {giant} end"), (3, None), (4, "nothing of it"), (5, " ".join(giant.split()[:1500])), (None, f"x {giant}"), (2, f"begin {giant} end")]
    docs = spark.createDataFrame(rows, "doc_id long, text string").withColumn("item_id", F.lit(-1))
    items = spark.createDataFrame([(None, "three words"), (7, giant), (8, ""), (9, None), (10, "in"), (10, "a"), (11, "words three")], "item_id long, text string")
    for block in (1_000_000, 400):
        got = Counter(tuple(r) for r in decontaminate.contaminated_pairs(docs, items, block_shingles=block).collect())
        assert got == Counter([(1, None, 1, 1), (2, 7, 2996, 2996), (2, 7, 2996, 2996), (None, 7, 2996, 2996), (1, 10, 2, 2)])
        assert sorted(r["doc_id"] for r in decontaminate.drop_contaminated(docs, items, block_shingles=block).collect()) == [3, 4, 5]


def test_recall_of_the_sketches(spark):
    """Items of every size partition, whole or in part, in long texts; shingles spread over the text too."""
    rng = np.random.default_rng(5)
    items, docs, wanted = [], [], set()
    for i in range(240):
        size = int(rng.choice([13, 20, 36, 60, 130, 300]))
        words = [f"i{i}w{k}" for k in range(size)]
        items.append((i, " ".join(words)))
        filler = [f"f{x}" for x in rng.integers(0, 4000, int(rng.integers(200, 6000)))]
        kept = words[: int(np.ceil(0.8 * (size - 4))) + 4] if i % 3 == 0 else words
        if i % 3 == 1 and size > 40:  # in halves, far apart
            docs.append((i, " ".join([*words[: size // 2 + 2], *filler, *words[size // 2 - 2 :]])))
        else:
            at = int(rng.integers(0, len(filler)))
            docs.append((i, " ".join([*filler[:at], *kept, *filler[at:]])))
        mine = shingle_set(docs[-1][1])
        goal = shingle_set(items[-1][1])
        if len(goal & mine) >= 0.8 * len(goal):
            wanted.add((i, i))
    found = {(r["doc_id"], r["item_id"]) for r in decontaminate.contaminated_pairs(spark.createDataFrame(docs, "doc_id long, text string"), spark.createDataFrame(items, "item_id long, text string")).collect()}
    assert found <= wanted and len(found) >= 0.99 * len(wanted) and len(wanted) > 200


def test_no_short_item_is_missed(spark):
    """Items of one to nine shingles, each word for word inside a text of its own."""
    rng = np.random.default_rng(8)
    items = [(i, " ".join(f"q{i}x{k}" for k in range(5 + i % 9))) for i in range(450)]
    filler = [" ".join(f"w{x}" for x in rng.integers(0, 5000, int(rng.integers(50, 500)))) for _ in items]
    docs = spark.createDataFrame([(i, f"{filler[i]} {text} {filler[-i]}") for i, text in items], "doc_id long, text string")
    known = spark.createDataFrame(items, "item_id long, text string")
    wanted = {(i, i, 1 + i % 9, 1 + i % 9) for i, _ in items}
    assert {tuple(r) for r in decontaminate.contaminated_pairs(docs, known).collect()} == wanted
    assert {tuple(r) for r in decontaminate.contaminated_pairs(docs, known, block_shingles=900).collect()} == wanted
    assert decontaminate.drop_contaminated(docs, known).count() == 0


# --- the whole ---


def test_pipeline(spark, sf):
    import corpus_pipeline

    docs = spark.read.parquet(f"{sf}/documents.parquet")
    kept = docs
    for name, stage in corpus_pipeline.STAGES[:-1]:
        kept = corpus_pipeline.written(stage(spark, kept, sf), name)
        assert kept.columns == docs.columns
    pieces = corpus_pipeline.run(spark, sf).collect()
    assert {p["doc_id"] for p in pieces} == {r["doc_id"] for r in kept.collect()}
    assert 0 < kept.count() < docs.count()


def test_pipeline_ends_in_token_ids(spark, sf, library):
    import corpus_pipeline

    docs = spark.read.parquet(f"{sf}/documents.parquet").limit(20)
    whole = defaultdict(list)
    for p in corpus_pipeline.STAGES[-1][1](spark, docs, sf).collect():
        whole[p["doc_id"]].append((p["start"], bytes(p["ids"])))
    for r in docs.collect():
        ids = np.frombuffer(b"".join(x for _, x in sorted(whole[r["doc_id"]])), "<u4")
        assert ids.tolist() == [*library.encode(r["text"] or "", add_special_tokens=False).ids, packing.END_ID]
