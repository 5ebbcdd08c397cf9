"""What needs no session: each method against brute force, and the odd inputs."""

import random
import struct
import tracemalloc
from collections import Counter

import numpy as np
from coverjoin import _tokenizer_assets
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from tokenizers import Tokenizer

from coverjoin.llm import bpe, decontam, flac, jaccard, langid, licenses, pii, sharding, substrings

MODEL = bpe.Bpe(_tokenizer_assets.path("word_bpe_49k.json"))
LIBRARY = Tokenizer.from_file(_tokenizer_assets.path("word_bpe_49k.json"))


@settings(max_examples=300, deadline=None)
@given(st.text(alphabet="abcdefghij'st Σİßé́\n\t\x1c\x85\xa0.,!0１日ا😀<|>ǅ²", max_size=40) | st.text(max_size=20))
def test_bpe_equals_the_library(text):
    if any(0xD800 <= ord(c) < 0xE000 for c in text):
        return
    want = LIBRARY.encode(text, add_special_tokens=False).ids
    assert MODEL.encode(text) == want
    assert MODEL.decode(want) == LIBRARY.decode(want, skip_special_tokens=False)


def test_bpe_special_tokens_and_long_words():
    for text in ("a<|startoftext|>b<|endoftext|>", "<|", "x" * 5000, "ab" * 3000 + "!"):
        assert MODEL.encode(text) == LIBRARY.encode(text, add_special_tokens=False).ids


def test_bpe_in_step_equals_one_by_one():
    rng = random.Random(9)
    words = list({"".join(rng.choices("abcdetnioss", k=rng.choice([1, 2, 3, 6, 7, 14, 15, 30, 31, 62, 63, 90]))) for _ in range(600)} | {"é" * n for n in range(1, 40)})
    ids, tokens = MODEL.spell(words)
    for w in words:
        made = MODEL.merge(w.encode())
        assert ids[w] == " ".join(map(str, made)) and tokens[w] == MODEL.decode(made)
    assert MODEL.spell([]) == ({}, {})


def test_bpe_forgets(monkeypatch):
    monkeypatch.setattr(bpe, "REMEMBERED", 5)
    texts = ["the cat's hat, the end<|endoftext|>x", "", "one two three four five six seven", "the cat's hat"]
    for _ in range(2):
        assert [[int(x) for x in i.split()] for i, _ in MODEL.encode_all(texts)] == [LIBRARY.encode(t, add_special_tokens=False).ids for t in texts]


def test_pair_tree():
    rng = random.Random(1)
    for n in (1, 2, 3, 7, 16):
        leaves = [rng.randrange(100) for _ in range(n)]
        tree = bpe.PairTree(list(leaves))
        for _ in range(50):
            i, v = rng.randrange(n), rng.randrange(100)
            leaves[i] = v
            tree.put(i, v)
            assert tree.node[1] == min(leaves)


def test_language_phrases():
    a = langid.SuffixAutomaton(b"banana nab")
    assert a.phrases(b"banana") == 1 and a.phrases(b"zan") == 2 and a.phrases(b"anab zz") == 5 and a.phrases(b"") == 0
    p = langid.CrossParser({"en": ["the cat sat on the mat with the hat"], "xx": ["zuq zaq qux quz zix"]})
    assert p.predict("the mat")[0] == "en" and p.predict("zaq qux")[0] == "xx"
    assert p.predict(None)[:2] == ("und", 0.0) and p.predict("12 !!")[0] == "und" and p.predict("")[0] == "und"
    assert langid.CrossParser({}).predict("the")[0] == "und"
    many = langid.CrossParser({f"l{i:03}": [f"word{chr(97 + i % 26)}{chr(97 + i // 26)} only here"] for i in range(300)})
    assert len(many.languages) == 300 and many.predict("wordba only")[0] == "l001"


def test_language_phrases_in_step():
    """Phrases of many texts in all automata at once are those of one text in one automaton, across words."""
    rng = random.Random(11)
    automata = [langid.SuffixAutomaton(t) for t in (b"the cat sat on the mat", b"zuq zaq quux", b"", bytes(rng.choices(b"abc ", k=3000)))]
    parsers = langid.Parsers(langid.ArcTable(automata))
    texts = [bytes(rng.choices(b"thecasonmzuqb \xff", k=rng.randint(0, 60))) for _ in range(400)]
    sizes = np.array([len(t) for t in texts])
    got = parsers.phrases(np.frombuffer(b"".join(texts), dtype=np.uint8), np.cumsum(sizes) - sizes, sizes)
    assert got.tolist() == [[a.phrases(t) for t in texts] for a in automata]


def test_driver_holds_one_automaton_at_a_time(monkeypatch):
    """The peak of learning 8 languages stays under what the automata of all of them would take together."""
    monkeypatch.setattr(langid, "SAMPLE_BYTES", 6000)
    rng = random.Random(21)
    words = lambda: [" ".join("".join(rng.choices("abcdefghij", k=rng.randint(2, 9))) for _ in range(10)) for _ in range(400)]
    samples = {f"l{i}": words() for i in range(8)}
    langid._letters()
    tracemalloc.start()
    automaton = langid.SuffixAutomaton(langid.running([" ".join(samples["l0"])])[0][:6000].tobytes())
    one = tracemalloc.get_traced_memory()[0]
    del automaton
    tracemalloc.reset_peak()
    langid.CrossParser(samples)
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert one > 1 << 20 and peak < 5 * one


@settings(max_examples=200, deadline=None)
@given(st.lists(st.text(alphabet="abÀß İσ1.\n\0中é́", max_size=12) | st.none(), max_size=6))
def test_running_text(texts):
    data, cuts, letters = langid.running(texts)
    for i, t in enumerate(texts):
        low = (t or "").lower()
        want = "".join(c if c.isalpha() else " " for j, c in enumerate(low) if c.isalpha() or j and low[j - 1].isalpha())
        assert data[cuts[i] : cuts[i + 1]].tobytes().decode() == want and letters[i] == sum(c.isalpha() for c in low)


def test_language_of_long_texts():
    p = langid.CrossParser({"en": ["the cat sat on the mat with the hat"], "xx": ["zuq zaq qux quz zix"]})
    assert p.predict("the cat " * 20_000)[0] == "en" and p.predict_all(["zuq zaq " * 5000, None, "the hat"])[0][0] == "xx"


def test_t_occurrence_equals_all_pairs():
    rng = random.Random(4)
    for _ in range(60):
        base = [rng.sample(range(400), rng.randint(1, 40)) for _ in range(4)]
        sets = []
        for _ in range(25):
            s = set(rng.choice(base))
            for _ in range(rng.randint(0, 4)):
                s.add(rng.randrange(400))
            sets.append(np.array(sorted(s), dtype=np.uint64))
        want = jaccard.UnionFind(len(sets))
        for i, a in enumerate(sets):
            for j, b in enumerate(sets[:i]):
                both = len(np.intersect1d(a, b))
                if 100 * both >= 80 * (len(a) + len(b) - both):
                    want.join(i, j)
        got = jaccard.UnionFind(len(sets))
        for i, j in jaccard.t_occurrence(sets):
            got.join(i, j)
        assert [got.find(i) for i in range(len(sets))] == [want.find(i) for i in range(len(sets))]


def test_shingle_sets():
    assert len(jaccard.shingle_set(b"")) == 0 and len(jaccard.shingle_set(b"a b")) == 1
    assert len(jaccard.shingle_set(b"A b C d E f")) == 2
    assert (jaccard.shingle_set(b"A\tB\x0bc d e") == jaccard.shingle_set(b"a b C D e")).all()
    assert len(jaccard.shingle_set("a\xa0b c".encode())) == 1


def test_decontamination_windows():
    rng = random.Random(2)
    words = [f"w{i}" for i in range(500)]
    item = rng.sample(words, 40)
    d = decontam.Detector([(7, " ".join(item)), (8, None), (9, ""), (10, "only three words"), (7, " ".join(item))])
    near = [w if i != 1 else "changed" for i, w in enumerate(item)]
    for inner, hit in ((item, True), (near, True), (rng.sample(words, 40), False)):
        text = " ".join(rng.sample(words, 30) + inner + rng.sample(words, 30))
        assert bool(d.scan(text)) == hit
    assert d.scan(None) == [] and d.scan("!") == [] and d.scan("x only three words y")[0][0] == 10
    prints = np.array([rng.getrandbits(64) for _ in range(300)], dtype=np.uint64)
    index = decontam.HammingBlocks(prints, 20)
    q = np.uint64(rng.getrandbits(64))
    assert sorted(p for p, _ in index.near(q)) == [i for i, x in enumerate(prints) if int(x ^ q).bit_count() <= 20]


def test_decontamination_equals_brute_force():
    rng = random.Random(8)
    words = [f"w{i}" for i in range(300)]
    items = [(i, rng.choices(words, k=rng.randint(5, 60))) for i in range(12)]
    d = decontam.Detector([(i, " ".join(w)) for i, w in items])
    shorter = 0
    for _ in range(300):
        inner = list(rng.choice(items)[1])
        for _ in range(rng.randint(0, 4)):
            at = rng.randrange(len(inner))
            inner[at : at + 1] = rng.choice(([], ["new"]))
        around = rng.choice((0, 0, 3, 30))
        if not around:  # a text that is an item less some words of its ends
            inner = list(rng.choice(items)[1])
            inner = inner[rng.randint(0, 3) : len(inner) - rng.randint(0, 3)]
        text = rng.choices(words, k=around) + inner + rng.choices(words, k=around)
        want = {}
        for i, w in items:
            bag = Counter(decontam.shingles(w))
            windows = [text[s : s + len(w)] for s in range(max(1, len(text) - len(w) + 1))]
            if windows[0] and (best := max(decontam.weighted_jaccard(Counter(decontam.shingles(v)), bag) for v in windows)) >= 0.8:
                want[i] = best
                shorter += len(text) < len(w)
        assert {r[0]: r[3] for r in d.scan(" ".join(text))} == want
    assert shorter > 20
    d = decontam.Detector([(1, " ".join(words[:50]))])
    assert d.scan(" ".join(words[:49]))[0][:4] == (1, 0, 49, 45 / 46)


def brute_repeats(t, least):
    out = []
    for n in range(least, len(t)):
        at: dict = {}
        for i in range(len(t) - n + 1):
            at.setdefault(t[i : i + n], []).append(i)
        for v in at.values():
            left, right = {t[i - 1] if i else -1 for i in v}, {t[i + n] if i + n < len(t) else -1 - i for i in v}
            if len(v) > 1 and (len(left) > 1 or -1 in left) and len(right) > 1:
                out.append((n, v))
    return sorted(out)


@settings(max_examples=150, deadline=None)
@given(st.text(alphabet="ab", min_size=1, max_size=40))
def test_maximal_repeats(text):
    t = text.encode()
    assert sorted(substrings.maximal_repeats(t, 3)) == brute_repeats(t, 3)


def test_anchors_cover_every_window():
    rng = np.random.default_rng(3)
    for raw in (rng.integers(97, 123, 700, dtype=np.uint8), np.full(300, 97, dtype=np.uint8), np.frombuffer(b"ab c" * 90, dtype=np.uint8)):
        at, h = substrings.anchors(raw)
        for s in range(len(raw) - substrings.LENGTH + 1):
            assert ((at >= s) & (at + substrings.GRAM <= s + substrings.LENGTH)).any()
        assert len(at) == len(h)


def test_feistel_and_formats():
    f = pii.Feistel(b"k", "t", 1000)
    assert sorted(map(f, range(1000))) == list(range(1000)) and all(f(f(i), True) == i for i in range(1000))
    p = pii.Pseudonyms(b"key")
    for kind, v in {"card": "4111 1111 1111 1111", "iban": "DE89 3704 0044 0532 0130 00", "ssn": "123-45-6789", "phone": "+1 (988) 555-2485", "ip": "42.144.35.254", "date": "28/02/2021", "email": "some.one42@example.com", "secret": "password=b7db7aa4a5fcc78305"}.items():
        made = getattr(p, kind)(v)
        assert made != v and getattr(p, kind)(made, True) == v and getattr(pii.Pseudonyms(b"key"), kind)(v) == made
        text, found = pii.pseudonymise(f"x {v} y", p)
        assert found == [kind] and v not in text, (kind, text, found)
    for plain in ("4111 1111 1111 1112", "2021-02-30", "999.1.1.1", "000-12-3456", "no numbers"):
        assert pii.pseudonymise(f"a {plain} b", p) == (f"a {plain} b", [])
    assert pii.luhn(p.card("4111111111111111")) and pii.mod97(p.iban("DE89370400440532013000")) == 1


def test_patience_alignment():
    assert licenses.align("a b c d e".split(), "a x c b e".split()) == [(0, 0), (2, 2), (4, 4)]
    text = "Intro. " + licenses.TEMPLATES["mit-text"][1].replace("free of charge", "free of any charge") + " end"
    found = licenses.scan(text)
    assert found[0][0] == "mit-text" and found[0][5] > 0.9
    assert licenses.scan("Licensed under CC BY-NC 4.0.")[0][0] == "cc-by-nc-4.0"
    assert licenses.scan(None) == [] and licenses.scan("") == [] and licenses.scan("the mit is a school") == []


def test_licenses_with_words_lost_or_put_in():
    rng = random.Random(3)
    found = lambda t: [h[0] for h in licenses.scan("Some words before. " + t + " Some words after.")]
    assert found(licenses.TEMPLATES["mit-text"][1].replace("hereby ", "")) == ["mit-text"]
    assert found(licenses.TEMPLATES["isc"][1].replace("hereby ", "")) == ["isc"]
    assert found(licenses.TEMPLATES["apache-2.0-notice"][1].replace("apache", "apahce")) == ["apache-2.0-notice"]
    assert found(licenses.TEMPLATES["mpl-2.0"][1].replace("mozilla", "mozila")) == ["mpl-2.0"]
    assert found(licenses.TEMPLATES["gpl-3.0-notice"][1].replace("gnu", "gun")) == ["gpl-3.0-notice"]
    assert licenses.scan("released under the terms of the MIT license")[0][::5] == ("mit", 1.0)
    assert found("released under the apache license") == [] and found("the rights are theirs") == []
    for name, (_, text) in licenses.TEMPLATES.items():
        words = text.split()
        if len(words) >= licenses.PHRASE:
            at = len(words) // 2
            put_in = words[:at] + ["own"] * (len(words) // 2) + words[at:]
            assert found(" ".join(put_in)) == [name]
            lost = set(rng.sample(range(len(words)), len(words) // 12))
            assert len(found(" ".join(w for q, w in enumerate(words) if q not in lost))) == 1
    assert found(" ".join([licenses.TEMPLATES["isc"][1]] * 3)) == ["isc"] * 3


def test_licenses_are_whole_and_told_apart():
    for name, (_, text) in licenses.TEMPLATES.items():
        assert [(h[0], h[5]) for h in licenses.scan("Before that. " + text + " and after")] == [(name, 1.0)], name
    start = "Redistribution and use in source and binary forms, with or without modification, are permitted provided that the following conditions are met: 1. Redistributions of source code must retain the above copyright notice, this list of conditions and the following disclaimer."
    assert licenses.scan(start) == []
    half = licenses.TEMPLATES["mit-text"][1].split()
    assert licenses.scan(" ".join(half[: len(half) // 2])) == []


@settings(max_examples=40, deadline=None)
@given(st.lists(st.text(max_size=300), min_size=1, max_size=6))
def test_flac_round_trip(texts):
    payloads = [flac.payload_of(t)[0] for t in texts]
    streams = flac.encode(payloads)
    assert flac.decode(streams) == payloads
    assert bytes(v + 128 for _, c in flac.read_stream(streams[0]) for v in c[0]) == payloads[0]


def test_flac_damage_offsets_and_predictors():
    payload = bytes(random.Random(1).choices(range(90, 120), k=64 * 50))
    (stream,) = flac.encode([payload])
    assert [s for s, _ in flac.read_stream(stream)] == [0, 1024, 2048, 3072]
    for at in (len(stream) // 2, len(stream) - 1, 20):
        bad = bytearray(stream)
        bad[at] ^= 1
        with pytest.raises(flac.Damaged):
            flac.decode([bytes(bad)])
    # a hand-made frame: linear predictor of order 2, stereo as left and side, 16 bits
    bits = ""

    def put(v, n):
        nonlocal bits
        bits += format(v & (1 << n) - 1, f"0{n}b")

    left, right = [100, 110, 121, 133, 146, 160, 175, 191] * 2, [90, 100, 115, 120, 140, 150, 170, 180] * 2
    side = [a - b for a, b in zip(left, right)]
    put(0x3FFE, 14), put(0, 2), put(7, 4), put(0, 4), put(8, 4), put(4, 3), put(0, 1), put(0, 8), put(len(left) - 1, 16)
    put(flac.crc8(int(bits, 2).to_bytes(len(bits) // 8, "big")), 8)
    for x, depth in ((left, 16), (side, 17)):
        put(0, 1), put(33, 6), put(0, 1)
        for v in x[:2]:
            put(v, depth)
        put(7, 4), put(3, 5), put(15, 8), put(-8, 8)
        put(0, 2), put(0, 4), put(4, 4)
        for i in range(2, len(x)):
            e = x[i] - (15 * x[i - 1] - 8 * x[i - 2] >> 3)
            u = 2 * e if e >= 0 else -2 * e - 1
            bits += "0" * (u >> 4) + "1"
            put(u & 15, 4)
    bits += "0" * (-len(bits) % 8)
    frame = int(bits, 2).to_bytes(len(bits) // 8, "big")
    crc = int(flac.crc16_many(np.frombuffer(frame, dtype=np.uint8), np.array([0]), np.array([len(frame)]))[0])
    info = struct.pack(">HH", 16, 16) + bytes(6) + (44100 << 44 | 1 << 41 | 15 << 36 | len(left)).to_bytes(8, "big") + bytes(16)
    (at, channels), = flac.read_stream(b"fLaC\x80\x00\x00\x22" + info + frame + crc.to_bytes(2, "big"))
    assert at == 0 and channels == [left, right]


def test_slot_map():
    m = sharding.SlotMap.even(40)
    g = m.grown()
    moved = [s for s in range(len(m.owner)) if m.owner[s] != g.owner[s]]
    assert all(g.owner[s] == 40 for s in moved) and max(Counter(g.owner).values()) - min(Counter(g.owner).values()) <= 4
    heavy = {s: 1 + 5 * (s % 40 == 3) for s in range(len(m.owner))}
    b = m.balanced(heavy)
    load = Counter()
    for s, o in enumerate(b.owner):
        load[o] += heavy[s]
    assert max(load.values()) - min(load.values()) <= 8 and b.version == 2
