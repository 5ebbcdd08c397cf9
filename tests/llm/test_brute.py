"""Registered queries and pipeline stages over whole small tables, each against a plain version of what it must return."""

import hashlib
import random
import re
import zlib
from collections import Counter

import duckdb
import pytest
from tokenizers import Tokenizer

import corpus_pipeline
from coverjoin.llm import bpe, common, decontam, flac, langid, licenses, linededup, pii, queries, sharding

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def docs():
    return sorted(duckdb.connect().execute(f"select doc_id, text from '{SF}/documents.parquet'").fetchall())


def sha(x: str | bytes) -> str:
    return hashlib.sha256(x.encode() if isinstance(x, str) else x).hexdigest()


def find(up, x):
    while up[x] != x:
        x = up[x]
    return x


def test_op1_equals_the_library(spark, docs):
    library = Tokenizer.from_file(queries.vocabulary())
    library.no_truncation()
    library.no_padding()
    want = {}
    for d, t in docs:
        ids = library.encode(t or "", add_special_tokens=False).ids
        want[d] = (len(ids), sha(" ".join(map(str, ids))), sha(library.decode(ids, skip_special_tokens=False)))
    assert {r.doc_id: (r.n_tokens, r.ids_sha256, r.decoded_sha256) for r in queries.op1_bpe(spark, SF).collect()} == want


def test_op2_equals_one_by_one(spark, docs):
    """Every document by itself, with the automata walked a byte at a time."""
    table = common.table(spark, SF, "documents")
    parser = langid.CrossParser(langid.sample(table))
    got = {r.doc_id: (r.lang_pred, r.score) for r in queries.op2_language(spark, SF).collect()}
    assert got == {d: parser.predict(t)[:2] for d, t in docs}


def windows(words, item, k=5):
    """Best weighted Jaccard similarity of an item with a window as long as it, or with a shorter text as a whole."""

    def bag(w):
        return Counter(" ".join(w[i : i + k]) for i in range(len(w) - k + 1)) if len(w) >= k else Counter([" ".join(w)] if w else [])

    want = bag(item)
    near = {i for i in range(len(words) - k + 1) if " ".join(words[i : i + k]) in want}
    if not near:
        return 0.0
    n, best = len(item), 0.0
    starts = {s for i in near for s in range(max(0, i + k - n), min(i, len(words) - n) + 1)} if len(words) >= n else {0}
    for s in starts:
        own = bag(words[s : s + n])
        both = sum((own & want).values())
        best = max(best, both / (sum(own.values()) + sum(want.values()) - both))
    return best


def test_op4_equals_brute_force(spark, docs):
    items = duckdb.connect().execute(f"select item_id, text from '{SF}/benchmark.parquet'").fetchall()
    split = {i: decontam.words_of(t) for i, t in items}
    want = {}
    for d, t in docs:
        words = decontam.words_of(t)
        for i, w in split.items():
            if w and (s := windows(words, w)) >= 0.8:
                want[d, i] = round(s, 9)
    got = {(r.doc_id, r.item_id): round(r.similarity, 9) for r in queries.op4_decontamination(spark, SF).collect()}
    assert got == want and len(want) >= 3


def test_simhash_radius_is_guaranteed_and_prunes():
    """All fingerprints within the radius are met; what is left after the distance is a small part of all."""
    import numpy as np

    rng = np.random.default_rng(3)
    prints = rng.integers(0, 1 << 63, 3000, dtype=np.uint64) * np.uint64(2) + rng.integers(0, 2, 3000, dtype=np.uint64)
    index = decontam.HammingBlocks(prints)
    kept = 0
    for q in prints[:200]:
        for _ in range(int(rng.integers(0, 21))):
            q = q ^ (np.uint64(1) << np.uint64(rng.integers(64)))
        near = dict(index.near(q))
        assert near == {i: int(n) for i, n in enumerate(np.bitwise_count(prints ^ q)) if n <= decontam.RADIUS}
        kept += len(near)
    assert kept / 200 / len(prints) < 0.05


def test_op6_links_equal_values_and_goes_back(spark, docs):
    texts = dict(docs)
    names = pii.Pseudonyms(queries.PSEUDONYM_KEY)
    seen: dict[str, str] = {}
    private = 0
    for r in queries.op6_pii(spark, SF).collect():
        old, new = texts[r.doc_id], r.text
        if old is None:
            assert new is None and r.n_private == 0
            continue
        made, kinds = pii.pseudonymise(old, names)
        assert new == made and r.n_private == len(kinds)
        private += r.n_private
        for a in re.findall(r"[\w.+-]+@[\w-]+\.[\w.]+", old):
            b = pii.pseudonymise(a, names)[0]
            assert seen.setdefault(a, b) == b and len(a) == len(b) and b.partition("@")[2] == a.partition("@")[2]
    assert private > 10 and len(set(seen.values())) == len(seen)


def test_op7_finds_whole_templates_wherever_they_stand(spark):
    rng = random.Random(4)
    words = "lorem ipsum dolor sit amet consectetur adipiscing elit sed do".split()
    rows, want = [], {}
    for n, (name, (_, text)) in enumerate(sorted(licenses.TEMPLATES.items())):
        rows.append((n, " ".join(rng.choices(words, k=40)) + "\n" + text.upper() + "\n" + " ".join(rng.choices(words, k=40))))
        want[n] = name
    df = spark.createDataFrame([*rows, (1000, " ".join(rng.choices(words, k=300)))], "doc_id long, text string")
    got = {r.doc_id: {s.license for s in r.spans if s.coverage == 1.0} for r in licenses.scan_documents(df).collect()}
    assert not got.pop(1000) and all(want[d] in names for d, names in got.items())


def lines_gone(docs):
    """Places of lines that go: exact similarity of all pairs of distinct lines, components, the first occurrence stays."""
    first, order = {}, []
    for d, t in docs:
        for i, line in enumerate((t or "").split("\n") if t is not None else []):
            if line.strip(" \t\r\f\x0b"):
                first.setdefault(line, len(first))
                order.append((d, i, line))
    sets = [frozenset(x.encode()[i : i + 5] for i in range(max(1, len(x.encode()) - 4))) for x in first]
    by_size = sorted(range(len(sets)), key=lambda i: len(sets[i]))
    up = {i: i for i in range(len(sets))}
    for at, i in enumerate(by_size):
        for j in by_size[at + 1 :]:
            if len(sets[i]) < 0.8 * len(sets[j]):
                break
            both = len(sets[i] & sets[j])
            if both >= 0.8 * (len(sets[i]) + len(sets[j]) - both):
                a, b = find(up, i), find(up, j)
                up[max(a, b)] = min(a, b)
    seen, gone = set(), set()
    for d, i, line in order:
        root = find(up, first[line])
        if root in seen:
            gone.add((d, i))
        seen.add(root)
    return gone


def test_op8_against_all_pairs_of_lines(spark, docs):
    want = lines_gone(docs)
    table = common.table(spark, SF, "documents").select("doc_id", "text")
    got = {(r.doc_id, r.line_no) for r in linededup.repeated_lines(table).collect()}
    assert got <= want and len(got) >= 0.99 * len(want) > 50
    counts = Counter(d for d, _ in got)
    for r in queries.op8_lines(spark, SF).collect():
        old = dict(docs)[r.doc_id]
        kept = None if old is None else "\n".join(x for i, x in enumerate(old.split("\n")) if (r.doc_id, i) not in got)
        assert r.text == kept and r.n_removed == counts[r.doc_id]


def test_op9_maps_are_stored_reread_and_rebalanced(spark, tmp_path, docs):
    at, even = f"file://{tmp_path}/maps", sharding.SlotMap.even(7, 64)
    table = common.table(spark, SF, "documents")
    rows = sharding.assign(table, even, path=at).collect()
    loads = Counter()
    for r in rows:
        loads[r.vslot] += r.size
        assert even.owner[r.vslot] == r.shard and r.map_version == 1
    assert all(r.slot_bytes == loads[r.vslot] for r in rows)
    assert sharding.SlotMap.load(spark, at, 1) == even and sharding.SlotMap.load(spark, at, 2) == even.grown()
    records = sharding.slotted(table, 64)
    better = sharding.rebalance(records, even, at + "2")
    assert sharding.SlotMap.load(spark, at + "2", 2) == better and better.owner != even.owner
    held = lambda m: [sum(n for s, n in loads.items() if m.owner[s] == o) for o in range(7)]
    assert max(held(better)) - min(held(better)) < max(held(even)) - min(held(even))
    again = {r.doc_id: r.shard for r in sharding.assign(table, sharding.SlotMap.load(spark, at + "2", 2), path=at + "3").collect()}
    assert all(again[r.doc_id] == better.owner[r.vslot] for r in rows)


def test_op10_equals_the_general_reader(spark, docs):
    """Stored streams, read by the reader that takes any FLAC stream, give the payload that the query digests."""
    media = {r.doc_id: r.media for r in flac.store_documents(common.table(spark, SF, "documents"), media=True).collect()}
    rows = {r.doc_id: r for r in queries.op10_flac(spark, SF).collect()}
    for n, (d, t) in enumerate(docs):
        raw = (t or "").encode()
        payload = raw + b"\0" * (64 - len(raw) % 64 if len(raw) % 64 or not raw else 0)
        r = rows[d]
        assert (r.n_bytes, r.payload_bytes, r.payload_sha256, r.tail_crc32) == (len(raw), len(payload), sha(payload), zlib.crc32(payload[-64:]))
        assert (r.media_bytes, r.media_sha256) == (len(media[d]), sha(media[d]))
        if n % 20 == 0 and len(payload) < 20_000:
            got = bytes(v + 128 for _, x in flac.read_stream(media[d]) for v in x[0])
            assert got == payload or bytes(v & 255 for _, x in flac.read_stream(media[d]) for v in x[0]) == payload


LONG = "lorem ipsum dolor sit amet consectetur adipiscing elit sed do eiusmod tempor incididunt ut labore et dolore magna aliqua ut enim ad minim veniam"
ODD = [(1, "Some words here"), (2, None), (3, ""), (4, " \n\n "), (5, LONG), (6, LONG), (7, LONG + " more"), (8, "x" * 30_000), (5, LONG), (None, "no id at all"), (9, "line one is here\n" + LONG + "\nline one is here")]


@pytest.fixture(scope="module")
def odd(spark):
    """Odd rows, beside columns whose names operators use for themselves."""
    clash = "_gone_id long, _gone string, n_lines string, n_removed string, h1 string, band string, root string, component_id string, digest string"
    return spark.createDataFrame([(i, t, "en", *[None] * 9) for i, t in ODD], f"doc_id long, text string, lang string, {clash}")


def test_values_on_odd_rows(spark, odd):
    def of(df, *columns):
        return sorted((tuple(r[c] for c in ("doc_id", *columns)) for r in df.collect()), key=str)

    def want(f):
        return sorted(((i, *f(i, t)) for i, t in ODD), key=str)

    model = Tokenizer.from_file(queries.vocabulary())
    assert of(bpe.encode_documents(odd, queries.vocabulary()), "n_tokens") == want(lambda i, t: (len(model.encode(t or "", add_special_tokens=False).ids),))
    assert of(langid.identify(odd), "lang_pred") == want(lambda i, t: ("en" if any(c.isalpha() for c in t or "") else "und",))
    assert of(flac.store_documents(odd), "n_bytes") == want(lambda i, t: (len((t or "").encode()),))
    assert of(pii.pseudonymise_documents(odd, b"k"), "text", "n_private") == want(lambda i, t: (t, 0))
    assert of(licenses.scan_documents(odd), "n_found") == want(lambda i, t: (0,))
    assert of(sharding.assign(odd, sharding.SlotMap.even(5, 64)), "size") == want(lambda i, t: (16 + len((t or "").encode()),))
    line = {6: ("", 1), 7: ("", 1), 9: ("line one is here", 2)}
    got = of(linededup.dedup_lines(odd.select("doc_id", "text")), "text")
    assert got == want(lambda i, t: (line.get(i, (t,))[0],))


def test_lines_keep_columns_of_clashing_names(odd):
    out = linededup.dedup_lines(odd)
    assert out.columns == odd.columns and out.count() == len(ODD)
    assert {r.doc_id: r.text for r in out.collect()}[9] == "line one is here"


@pytest.mark.parametrize("name", [n for n, _ in corpus_pipeline.STAGES])
def test_stages_on_odd_rows_and_empty_tables(spark, odd, name):
    stage = dict(corpus_pipeline.STAGES)[name]
    rows = stage(spark, odd, SF)
    assert stage(spark, odd.limit(0), SF).count() == 0
    if name != "bpe":
        assert rows.columns == odd.columns
    left = Counter(r.doc_id for r in rows.collect())
    everything = Counter(i for i, _ in ODD)
    gone = {"language": {2, 3, 4}, "lines": {6, 7}, "jaccard": {6, 7}, "decontamination": set(), "bpe": set()}[name]
    assert left == Counter({i: n for i, n in everything.items() if i not in gone})


def test_pipeline_against_plain_stages(spark, docs):
    """Each stage held against a plain version of it on what the stage before kept."""
    items = [decontam.words_of(t) for _, t in duckdb.connect().execute(f"select item_id, text from '{SF}/benchmark.parquet'").fetchall()]
    now, table = list(docs), common.table(spark, SF, "documents")
    for name, stage in corpus_pipeline.STAGES:
        with common.dropping() as keep:
            made = keep(common.stage(stage(spark, table, SF), name))
        got = {r.doc_id: r.text for r in made.collect()} if name != "bpe" else None
        if name == "language":
            assert got == {d: t for d, t in now if any(c.isalpha() for c in t or "")}
        elif name == "lines":
            gone = lines_gone(now)
            want = {}
            for d, t in now:
                left = "\n".join(x for i, x in enumerate(t.split("\n")) if (d, i) not in gone)
                if left.strip() or left == t:
                    want[d] = left
            assert sum(got.get(d) == t for d, t in want.items()) >= 0.99 * len(want) and len(got) - len(want) <= 0.01 * len(want)
        elif name == "jaccard":
            sets = {}
            for d, t in now:
                w = re.findall(r"[^\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m[0].lower(), t or ""))
                sets[d] = {tuple(w[i : i + 5]) for i in range(len(w) - 4)} or ({tuple(w)} if w else set())
            up = {d: d for d in sets}
            for a, s in sets.items():
                for b, t in sets.items():
                    if b < a and s and 100 * len(s & t) >= 80 * len(s | t):
                        x, y = find(up, a), find(up, b)
                        up[max(x, y)] = min(x, y)
            assert got == {d: t for d, t in now if find(up, d) == d}
        elif name == "decontamination":
            assert got == {d: t for d, t in now if not any(w and windows(decontam.words_of(t), w) >= 0.8 for w in items)}
        else:
            library = Tokenizer.from_file(queries.vocabulary())
            assert {r.doc_id: r.n_tokens for r in made.collect()} == {d: len(library.encode(t, add_special_tokens=False).ids) for d, t in now}
            return
        now, table = sorted(got.items()), made
