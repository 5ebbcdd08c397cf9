"""The operators on a session: small tables with every odd row, against brute force."""

import hashlib
import random
import re
import zlib

import duckdb
import pytest

from coverjoin.llm import bpe, components, decontam, flac, jaccard, langid, licenses, linededup, pii, queries, sharding, substrings

DOCS = "/root/testdata/sf0.001/documents.parquet"
LONG = "lorem ipsum dolor sit amet consectetur adipiscing elit sed do eiusmod tempor incididunt ut labore et dolore magna aliqua ut enim ad minim veniam"
ODD = [(1, "Some words here"), (2, None), (3, ""), (4, " \n\n "), (5, LONG), (6, LONG), (7, LONG + " more"), (8, "x" * 30_000), (5, LONG), (None, "no id at all"), (9, "line one is here\n" + LONG + "\nline one is here")]


@pytest.fixture(scope="module")
def odd(spark):
    return spark.createDataFrame([(i, t, "en", "s", 1, 2, 3) for i, t in ODD], "doc_id long, text string, lang string, source string, line int, n long, place string")


@pytest.fixture(scope="module")
def empty(odd):
    return odd.limit(0)


@pytest.fixture(scope="module")
def docs():
    return sorted(duckdb.connect().execute(f"select doc_id, text from '{DOCS}'").fetchall())


OPERATORS = {
    "bpe": lambda d: bpe.encode_documents(d, queries.vocabulary()),
    "language": langid.identify,
    "jaccard": jaccard.similarity_classes,
    "decontam": lambda d: decontam.contaminated(d, d.sparkSession.createDataFrame([(1, LONG), (2, None)], "item_id long, text string")),
    "substrings": substrings.remove_repeats,
    "pii": lambda d: pii.pseudonymise_documents(d, b"k"),
    "licenses": licenses.scan_documents,
    "lines": linededup.dedup_lines,
    "sharding": lambda d: sharding.assign(d, sharding.SlotMap.even(5, 64)),
    "flac": flac.store_documents,
}


@pytest.mark.parametrize("name", OPERATORS)
def test_odd_rows_and_empty_tables(odd, empty, name):
    rows = OPERATORS[name](odd).collect()
    assert len(rows) == (5 if name == "decontam" else len(ODD))
    assert OPERATORS[name](empty).count() == 0


def test_sharding(spark):
    rows = queries.op9_sharding(spark, "/root/testdata/sf0.001").collect()
    for s in range(queries.SHARDS):
        assert sorted(r.slot for r in rows if r.shard == s) == list(range(sum(r.shard == s for r in rows)))
    assert all(r.grown_shard in (r.shard, queries.SHARDS) for r in rows)
    texts = dict(duckdb.connect().execute(f"select doc_id, text from '{DOCS}'").fetchall())
    assert all(r.size == 16 + len(texts[r.doc_id].encode()) and r.text_crc32 == zlib.crc32(texts[r.doc_id].encode()) for r in rows)


def test_jaccard_equals_brute_force(spark, docs, monkeypatch):
    monkeypatch.setattr(jaccard, "BLOCK", 3000)
    sets = {}
    for d, t in docs:
        w = re.findall(r"[^\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m[0].lower(), t or ""))
        sets[d] = {tuple(w[i : i + 5]) for i in range(len(w) - 4)} or ({tuple(w)} if w else set())
    up = {d: d for d in sets}

    def find(x):
        while up[x] != x:
            x = up[x]
        return x

    for a, s in sets.items():
        for b, t in sets.items():
            if b < a and s and 100 * len(s & t) >= 80 * len(s | t):
                x, y = find(a), find(b)
                up[max(x, y)] = min(x, y)
    got = {r[0]: (r[1], r[2]) for r in queries.op3_jaccard(spark, "/root/testdata/sf0.001").collect()}
    assert got == {d: (len(s), find(d)) for d, s in sets.items()}
    assert any(d != find(d) for d in sets)


def test_substrings_equal_brute_force(spark, docs):
    seen, want = set(), {}
    for d, t in docs:
        raw = (t or "").encode()
        hit = bytearray(len(raw))
        for i in range(len(raw) - substrings.LENGTH + 1):
            w = raw[i : i + substrings.LENGTH]
            if w in seen:
                hit[i : i + substrings.LENGTH] = b"\1" * substrings.LENGTH
            seen.add(w)
        kept = bytes(c for c, m in zip(raw, hit) if not m)
        want[d] = (len(raw), sum(hit), len(re.findall(b"\1+", bytes(hit))), hashlib.sha256(kept).hexdigest())
    got = {r[0]: tuple(r)[1:] for r in queries.op5_substrings(spark, "/root/testdata/sf0.001").collect()}
    assert got == want and sum(v[1] for v in want.values())


def test_language_on_held_out(spark):
    truth = dict(duckdb.connect().execute(f"select doc_id, lang from '{DOCS}'").fetchall())
    rows = [r for r in queries.op2_language(spark, "/root/testdata/sf0.001").collect() if r.held_out]
    assert sum(r.lang_pred == truth[r.doc_id] for r in rows) >= 0.95 * len(rows)
    assert all(r.held_out == (zlib.crc32(str(r.doc_id).encode()) % 4 == 2) and 0 <= r.score <= 1 for r in rows)


def test_near_lines_keep_the_first(spark):
    words = "alpha bravo charlie delta echo foxtrot golf hotel india juliet kilo lima mike november oscar papa quebec romeo sierra tango uniform victor".split()
    first = " ".join(words)
    near = first.replace("hotel", "hostel")
    df = spark.createDataFrame([(1, f"own line one\n{first}\n\ntail"), (2, f"{near}\nother stuff entirely"), (3, f"x y z\n\n{first}"), (4, near)], "doc_id long, text string")
    got = {r.doc_id: r.text for r in linededup.dedup_lines(df).collect()}
    assert got == {1: f"own line one\n{first}\n\ntail", 2: "other stuff entirely", 3: "x y z\n", 4: ""}
    assert {r.doc_id for r in linededup.dedup_lines(df, drop_emptied=True).collect()} == {1, 2, 3}


def alike_lines(texts):
    """Brute force: pairs of places whose 5-byte shingles have a Jaccard similarity of 0.8 or more."""
    sets = [{t.encode()[i : i + 5] for i in range(max(1, len(t.encode()) - 4))} for t in texts]
    return {(i, j): len(a & b) / len(a | b) for j, b in enumerate(sets) for i, a in enumerate(sets[:j]) if len(a & b) >= 0.8 * len(a | b)}


def changed(rng, line, n):
    for _ in range(n):
        i = rng.randrange(len(line))
        line = line[:i] + rng.choice("abcdefghijklmnopqrstuvwxyz") + line[i + 1 :]
    return line


def linked_share(spark, texts, pairs):
    """How many of the pairs the operator puts into one group."""
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    kept = {r.doc_id: r.kept_doc_id for r in linededup.repeated_lines(df).collect()}
    return sum(kept.get(i, i) == kept.get(j, j) for i, j in pairs) / len(pairs)


def test_near_lines_are_found_at_the_threshold(spark):
    rng = random.Random(5)
    texts = []
    for _ in range(1500):
        line = " ".join("".join(rng.choices("abcdefghijklmnopqrstuvwxyz", k=rng.randint(2, 9))) for _ in range(rng.randint(8, 24)))
        texts += [line, changed(rng, line, rng.randint(1, 5))]
    pairs = {}
    for i in range(0, len(texts), 2):
        pairs |= {(i, i + 1): v for v in alike_lines(texts[i : i + 2]).values()}
    edge = [p for p, v in pairs.items() if v < 0.85]
    assert len(edge) > 200 and linked_share(spark, texts, edge) >= 0.98 and linked_share(spark, texts, list(pairs)) >= 0.99


def test_near_lines_of_one_start_are_all_found(spark, monkeypatch):
    monkeypatch.setattr(linededup, "BLOCK", 7)  # large bands are dealt into parts
    rng = random.Random(6)
    words = ["".join(rng.choices("abcdefghijklmnopqrstuvwxyz", k=rng.randint(3, 8))) for _ in range(400)]
    start, texts = " ".join(rng.sample(words, 12)), []
    for _ in range(400):
        line = start + " " + " ".join(rng.sample(words, 6))
        texts += [line, changed(rng, line, 1)]
    pairs = alike_lines(texts)
    assert len(pairs) >= 400 and linked_share(spark, texts, pairs) >= 0.995


def test_clusters_of_edited_lines(spark):
    """What goes of clusters of edited copies, held against components of all alike pairs."""
    rng = random.Random(8)
    texts = []
    for _ in range(60):
        line = " ".join("".join(rng.choices("abcdefghijklmnopqrstuvwxyz", k=rng.randint(2, 9))) for _ in range(rng.randint(8, 24)))
        own = [line]
        for _ in range(19):
            own.append(changed(rng, rng.choice(own), rng.randint(1, 4)))
        texts += own
    rng.shuffle(texts)
    up = list(range(len(texts)))

    def find(x):
        while up[x] != x:
            x = up[x]
        return x

    for i, j in alike_lines(texts):
        a, b = find(i), find(j)
        up[max(a, b)] = min(a, b)
    want = {i for i in range(len(texts)) if find(i) != i}
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    gone = {r.doc_id for r in linededup.repeated_lines(df).collect()}
    assert gone <= want and len(gone) >= 0.98 * len(want) > 500


def test_no_pair_of_a_large_band_is_left_out(spark, monkeypatch):
    """Hubs and neighbours miss most pairs of a large band; with those that follow, all are met that agree in enough minima."""
    monkeypatch.setattr(linededup, "NEAR", 1)
    monkeypatch.setattr(linededup, "SIDE", 16)
    rng = random.Random(12)
    base = "".join(rng.choices("abcdefghijklmnopqrstuvwxyz ", k=160))
    texts = [changed(rng, base[:110], 3) + "".join(rng.choices("abcdefghijklmnopqrstuvwxyz ", k=18)) for _ in range(80)]
    table = linededup.lines_of(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string"))
    band, s = {}, {}
    for r in linededup.bands(table).collect():
        band.setdefault(r.h1, set()).add(r.band)
        s[r.h1] = r.s & (1 << 64) - 1
    differ = lambda a, b: sum((s[a] ^ s[b]) >> 4 * j & 15 != 0 for j in range(linededup.MINIMA))
    want = {(a, b) for a in s for b in s if a < b and band[a] & band[b] and differ(a, b) <= linededup.MINIMA - linededup.AGREE}
    met, crowded = linededup.candidates(table)
    first = {tuple(r) for r in met.collect()}
    rest = {tuple(r) for r in linededup._others(crowded, spark.createDataFrame([], "node long, root long")).collect()}
    assert first < want and len(want - first) > 100 and first | rest == want


def test_pairs_of_a_large_band_leave_the_join_only_if_they_may_be_alike(spark, monkeypatch):
    """Lines of one common part: few of the pairs that agree in enough minima are alike, and those all stay."""
    monkeypatch.setattr(linededup, "NEAR", 1)
    monkeypatch.setattr(linededup, "CROWD", 8)
    monkeypatch.setattr(linededup, "SIDE", 16)
    rng = random.Random(15)
    base = "".join(rng.choices("abcdefghijklmnopqrstuvwxyz ", k=400))
    texts = []
    for n in (110, 330):  # lines with all their hashes there, and with a sample of them
        for _ in range(30):
            line = base[:n] + "".join(rng.choices("abcdefghijklmnopqrstuvwxyz ", k=n // 4))
            texts += [line, changed(rng, line, n // 100)]
    table = linededup.lines_of(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string"))
    h1 = {r.doc_id: r.h1 for r in table.collect()}
    alike = {tuple(sorted((h1[i], h1[j]))) for i, j in alike_lines(texts)}
    _, crowded = linededup.candidates(table)
    none = spark.createDataFrame([], "node long, root long")
    every = {tuple(r) for r in linededup._others(crowded, none).collect()}
    rows = [tuple(r) for r in linededup._others(crowded, none, table).collect()]
    assert set(rows) < every and len(rows) < 0.5 * len(every) and len(rows) == len(set(rows))
    assert len(alike & every) > 30 and alike & every <= set(rows)


def test_bitmaps_never_rule_out_an_alike_pair(spark):
    """Short and long lines with edits in one place: whatever is alike by all shingles is within what the bitmaps allow."""
    rng = random.Random(14)
    texts = []
    for n in (40, 90, 350, 430, 900, 3000):
        line = "".join(rng.choices("abcdefghijklmnop ", k=n))
        texts += [line, *(changed(rng, line, max(1, n // k)) for k in (250, 100, 70, 55, 50, 45, 40, 30, 10)), line[: int(n * 0.82)], line[: int(n * 0.79)]]
    table = linededup.lines_of(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string"))
    h1 = {r.doc_id: r.h1 for r in table.collect()}
    alike = {(h1[i], h1[j]) for i, j in alike_lines(texts)}
    pairs = spark.createDataFrame([(h1[i], h1[j]) for j in range(len(texts)) for i in range(j)], "a long, b long")
    near = {(r.a, r.b) for r in linededup._near_by_bitmap(pairs, table.select("h1", "line"), 0.8).collect()}
    assert len(alike) > 50 and alike <= near and len(near) < 600


def test_lines_that_repeat_themselves(spark):
    long = "".join(random.Random(3).choices("abcdefghij klmnop", k=3000))
    texts = ["=" * 500, "=" * 510, "ab" * 4000, "ab" * 4100, "lorem ipsum dolor " * 300, "lorem ipsum dolor " * 310, long, long[:1500] + "!" + long[1500:]]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    assert {(r.doc_id, r.kept_doc_id) for r in linededup.repeated_lines(df).collect()} == {(1, 0), (3, 2), (5, 4), (7, 6)}


def test_components(spark):
    edges = spark.createDataFrame([(i, i + 1) for i in range(1, 30)] + [(100, 50), (50, 50), (7, 100), (200, 201)], "a long, b long")
    got = {r.node: r.root for r in components.connected_components(edges).collect()}
    assert got == {**{i: 1 for i in [*range(1, 31), 100, 50]}, 200: 200, 201: 200}


def test_pcm_blocks(spark, odd):
    media = flac.store_documents(odd, media=True).select("doc_id", "media")
    rows = flac.pcm_blocks(media.unionByName(spark.createDataFrame([(77, b"nothing")], "doc_id long, media binary"))).collect()
    assert [r.damage for r in rows if r.doc_id == 77] == ["no FLAC stream"]
    assert sorted(r.sample_offset for r in rows if r.doc_id == 8) == list(range(0, 30_000, 1024))


def test_pipeline(spark):
    import corpus_pipeline

    rows = corpus_pipeline.run(spark, "/root/testdata/sf0.001").collect()
    assert len(corpus_pipeline.STAGES) == 5 and 100 < len(rows) <= 200 and all(r.n_tokens > 0 for r in rows)
