"""Token counts, byte pairs, media, licenses and language-model counts against their libraries, brute force and round trips."""

import hashlib
import math
import re
import time
import zlib
from collections import Counter

import numpy as np
from relayout import _tokenizer_assets as P
import pytest
import sentencepiece
import tiktoken
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from relayout.llm import bit_mixing, byte_bpe, language_model, licenses, media, token_counts

PIECES = token_counts.PieceCounter(token_counts.PieceModel(open(P.path("piece_bpe_32k.model"), "rb").read()))
SENTENCES = sentencepiece.SentencePieceProcessor(model_file=P.path("piece_bpe_32k.model"))
RANKS = byte_bpe.read_ranks(open(P.path("byte_bpe_50k.tiktoken"), "rb").read())
CODER = byte_bpe.ByteBpe(RANKS, P.PATTERN)
LIBRARY = tiktoken.Encoding("own", pat_str=P.PATTERN, mergeable_ranks=RANKS, special_tokens={})
TEXTS = ["", " ", "a", "  two  blanks ", "line\nend\n\n", "ﬁ ① 日本 😀", "don't we'll", "<s>x</s> <|endoftext|>", "▁mark", "\x00\x1c\x85", "x" * 5000, "ab " * 3000, "naïve œuvre ß"]
SCHEMA = "doc_id long, text string, n_tokens string"  # a column with a clashing name


def rows(spark, texts=TEXTS):
    return spark.createDataFrame([(None if i == 1 else i, None if i == 2 else t, "x") for i, t in enumerate(texts)], SCHEMA)


@given(st.text(max_size=40))
@settings(max_examples=300, deadline=None)
def test_counts_and_ids_are_the_libraries(text):
    text = text.encode("utf-8", "ignore").decode()
    assert PIECES.count(text) == len(SENTENCES.encode(text))
    assert CODER.encode(text) == LIBRARY.encode_ordinary(text)
    assert CODER.decode_packed(CODER.encode_packed(text)).decode() == text


@pytest.mark.parametrize("text", TEXTS)
def test_fixed_texts(text):
    assert PIECES.count(text) == len(SENTENCES.encode(text))
    assert CODER.encode(text) == LIBRARY.encode_ordinary(text)


@given(st.binary(min_size=1, max_size=12))
@settings(max_examples=200, deadline=None)
def test_backtracking_equals_merging(piece):
    assert CODER.encode_piece(piece) == CODER.by_ranks(piece)


def test_operators_on_odd_rows(spark):
    df = rows(spark)
    counts = token_counts.token_counts(df, P.path("piece_bpe_32k.model")).collect()
    assert len(counts) == len(TEXTS) and all(r.n_tokens == len(SENTENCES.encode(TEXTS[r.doc_id] if r.doc_id != 2 else "")) for r in counts if r.doc_id is not None)
    coded = byte_bpe.encode(df, P.path("byte_bpe_50k.tiktoken"), P.PATTERN)
    back = {r.doc_id: r.text for r in byte_bpe.decode(coded.drop("text", "n_tokens"), P.path("byte_bpe_50k.tiktoken"), P.PATTERN).collect()}
    assert all(back[i] == (t if i != 2 else "") for i, t in enumerate(TEXTS) if i != 1)
    trip = byte_bpe.round_trip(df, P.path("byte_bpe_50k.tiktoken"), P.PATTERN).collect()
    for r in trip:
        if r.doc_id not in (None, 2):
            ids = LIBRARY.encode_ordinary(TEXTS[r.doc_id])
            assert r.ids_sha256 == hashlib.sha256(np.array(ids, "<u4").tobytes()).hexdigest()
            assert r.decoded_sha256 == hashlib.sha256(TEXTS[r.doc_id].encode()).hexdigest()
    empty = df.where("false")
    assert token_counts.token_counts(empty, P.path("piece_bpe_32k.model")).count() == 0
    assert byte_bpe.round_trip(empty, P.path("byte_bpe_50k.tiktoken"), P.PATTERN).count() == 0


def marks_by_hand(payload):
    """Peaks and pairs frame by frame."""
    x = np.frombuffer(payload, np.uint8).astype(np.float32) - 128.0
    count = max(1, -(-(len(x) - media.FRAME) // media.HOP) + 1)
    x = np.pad(x, (0, (count - 1) * media.HOP + media.FRAME - len(x)))
    power = [np.abs(np.fft.rfft(x[t * media.HOP : t * media.HOP + media.FRAME] * media.WINDOW)) ** 2 for t in range(count)]
    peaks = []
    for t, p in enumerate(power):
        best = max(
            ((p[b], -b) for b in range(1, len(p) - 1) if p[b] > p[b - 1] and p[b] > p[b + 1] and all(p[b] >= power[o][b] for o in (t - 1, t + 1) if 0 <= o < count)), default=(0, 0)
        )
        if best[0] > 1e-3:
            peaks.append((t, -best[1]))
    pairs = sorted((t, b << 14 | c << 6 | u - t) for i, (t, b) in enumerate(peaks) for u, c in peaks[i + 1 : i + 1 + media.FAN] if u - t <= media.REACH)
    return [t for t, _ in pairs], [c for _, c in pairs]


def test_media_round_trip(spark):
    found = media.media_digests(rows(spark)).collect()
    for r in found:
        if r.doc_id in (None, 2):
            continue
        raw = TEXTS[r.doc_id].encode()
        payload = raw + b"\0" * (-len(raw) % 64 if raw else 64)
        assert (r.n_bytes, r.payload_bytes) == (len(raw), len(payload)) and len(payload) % 64 == 0
        assert r.payload_sha256 == hashlib.sha256(payload).hexdigest() and r.tail_crc32 == zlib.crc32(payload[-64:])
        wav = media.to_wav(payload)
        assert (r.media_bytes, r.media_sha256) == (len(wav), hashlib.sha256(wav).hexdigest())
        assert wav[:4] == b"RIFF" and wav[-len(payload) :] == payload
        frames, codes = marks_by_hand(payload)
        assert (r.frames, r.codes) == (frames, codes) and r.feature.startswith(f"{len(codes)}:")
    assert len({r.feature for r in found if r.doc_id in (0, 2)}) == 1  # equal payloads, equal values
    stored = media.store_media(rows(spark))
    for r in media.read_media(stored).collect():
        assert len(r.frames) == len(r.codes) and r.payload is not None
    assert media.media_digests(rows(spark).where("false")).count() == 0


def test_fingerprints_of_a_tone_and_of_blocks():
    tone = (128 + 100 * np.sin(2 * np.pi * 16 / 256 * np.arange(8192)) * (1 + 0.2 * np.sin(np.arange(8192) / 500))).astype(np.uint8)
    frames, codes = media.fingerprints(tone.tobytes())
    assert 16 in (codes >> 14).tolist() and (np.diff(frames) >= 0).all()
    noise = np.random.default_rng(1).integers(0, 256, 40_000, dtype=np.uint8).tobytes()
    whole = media.fingerprints(noise)
    before, media.BLOCK = media.BLOCK, 50
    cut = media.fingerprints(noise)
    media.BLOCK = before
    assert (whole[0] == cut[0]).all() and (whole[1] == cut[1]).all()


WORD = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")
LICENSED = [
    "Released under the MIT License.", "Apache License, Version 2.0 and under the MIT-License", "CC BY-NC 4.0", "cc by ncx", "nothing", "", "under the mit license " * 3,
    "GNU Lesser General Public License version 2.1", "All rights reserved. ünder the mit license",
]


@pytest.mark.parametrize("text", LICENSED)
def test_base_phrases_by_brute_force(text):
    low = "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in text)
    words = WORD.findall(low)
    places = [(i, label) for label, p in licenses.BASE.items() for i in range(len(words)) if words[i : i + len(p.split())] == p.split()]
    n, n_base, first, last, base, labels, score, _ = licenses.Scanner().scan(text.encode())
    assert (n, n_base) == (len(words), len(places))
    assert (first, last) == ((min(places)[0], max(places)[0]) if places else (None, None))
    assert base == ",".join(sorted({x for _, x in places})) and set(filter(None, base.split(","))) <= set(labels.split(","))
    assert 0 <= score <= 1


def test_contained_detections_are_suppressed():
    scan = licenses.Scanner().scan
    assert scan(b"GNU Lesser General Public License version 2.1")[5] == "lgpl-2.1"
    assert scan(b"licensed under the GNU General Public License, version 3")[5] == "gpl-3"
    assert scan(None)[:7] == (0, 0, None, None, "", "", 0.0)
    assert len(licenses.rules()) > 200


def slow_detections(text):
    """All matches of all rules, without the keyword gate; those inside a better one are left out pair by pair."""
    line = b" " + b" ".join(licenses.words_of(text)) + b" "
    found = [(m.start(), m.end(), r) for r, p in licenses.Scanner().rules for m in p.finditer(line)]
    order = lambda d: (-d[2].tier, d[0] - d[1], -d[2].priority, found.index(d))
    inside = lambda d, o: o is not d and o[0] <= d[0] and o[1] >= d[1] and order(o) < order(d)
    return sorted((line.count(b" ", 0, a - 1), line.count(b" ", 0, b), r.label) for a, b, r in (d for d in found if not any(inside(d, o) for o in found)))


SENTENCES_OF_LICENSES = [
    *LICENSED,
    "This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License, either version 3 of the License, or (at your option) any later version.",
    "Licensed under the Apache License, Version 2.0; you may not use this file except in compliance with the License.",
    "Permission is hereby granted, free of charge, to any person obtaining a copy. MIT License. BSD 3-Clause License, cc by-nc-sa 4.0",
    "This is free and unencumbered software released into the public domain. For more see unlicense.org",
]


@pytest.mark.parametrize("text", SENTENCES_OF_LICENSES)
def test_detections_by_brute_force(text):
    out = licenses.Scanner().scan(text.encode())
    want = slow_detections(text.encode())
    assert sorted((a, b, label) for label, a, b in out[7]) == want
    assert set(filter(None, out[5].split(","))) == {x[2] for x in want} | set(filter(None, out[4].split(",")))
    assert (out[6] > 0) == bool(want or out[4])


def test_long_texts_take_linear_time():
    began = time.perf_counter()
    assert len(CODER.encode("ab" * 1_000_000)) > 0
    assert len(CODER.encode("xq" * 20_000)) == len(LIBRARY.encode_ordinary("xq" * 20_000))
    scan = licenses.Scanner().scan
    out = scan(b"Licensed under the GNU GPL v3. Under the MIT License, Apache License version 2. " * 50_000)
    assert out[1] == 100_000 and "gpl-3" in out[5]
    assert time.perf_counter() - began < 60


def test_license_query_on_odd_rows(spark):
    assert licenses.license_scan(rows(spark)).count() == len(TEXTS)
    assert licenses.license_scan(rows(spark).where("false")).count() == 0


def test_language_model_base_by_brute_force(spark):
    texts = ["The cat sat", "the the dog", "", "A cat\ta cat", "unseen words here", "x" * 300, "the dog sat down"] * 4
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    out = {r.doc_id: r for r in language_model.language_model_scores(df).collect()}
    counts, ends = Counter(), 0
    for i, t in enumerate(texts):
        if zlib.crc32(str(i).encode()) % 7 != 2:
            counts.update(t.lower().split())
            ends += 1
    total, distinct = sum(counts.values()) + ends, len(counts) + 1
    for i, t in enumerate(texts):
        want = sum(math.log10((counts[w] + 1) / (total + distinct)) for w in t.lower().split()) + math.log10((ends + 1) / (total + distinct))
        r = out[i]
        assert abs(r.base_score - want) < 1e-9 and r.train_tokens == total
        assert r.n_known == sum(counts[w] > 0 for w in t.lower().split()) + 1 and r.n_tokens == len(t.split()) + 1
        assert r.score < 0 and math.isfinite(r.score)
    equal = {}
    for i, t in enumerate(texts):
        assert equal.setdefault(t, round(out[i].score, 9)) == round(out[i].score, 9)
    assert language_model.language_model_scores(df.where("false")).count() == 0


def small_learner(texts):
    counts = Counter(w for t in texts for w in t.split())
    code = bit_mixing.Code(bit_mixing.follows_of(list(counts), np.array(list(counts.values()), dtype=float)))
    learner = bit_mixing.Learner(code)
    for _ in range(3):  # three blocks: each is predicted by those before
        for block, _ in bit_mixing.blocks_of(texts, code):
            learner.learn(block)
        learner.refresh()
    tallies = np.stack([bit_mixing.tallies_of(x.reshape(-1, 2)) for x in learner.counts])
    return code, learner, bit_mixing.Model.unpack(learner.model.pack(), tallies), np.concatenate(learner.states)


MIXED = [b"the cat sat on the mat ", b"the dog sat on the log ", "d\u00e9j\u00e0 vu ".encode(), b"a b ab ba " * 40]


def rank_of(code, past, value):
    """Rank of a byte after the last three of ``past``, of which those before a blank count as blanks."""
    three = past[-3:]
    at = max((k for k in range(3) if three[k] == 32), default=0) if 32 in three else 0
    three = b" " * at + three[at:]
    row = (int.from_bytes(three, "little") * bit_mixing.STEP & 0xFFFFFFFF) >> (32 - bit_mixing.ROW_BITS)
    return int(code.ranks[row << 8 | value])


def bits_by_hand(text, code, model, states):
    """log10 of a text's probability, byte by byte and bit by bit, after the description of the method."""
    worths, refined, total = model.worths(), model.refined(), 0.0
    wide, full = (1 << 64) - 1, (1 << 32) - 1
    hashed = lambda raw: sum((c + 1) * pow(bit_mixing.PRIME, k, 1 << 64) for k, c in enumerate(raw)) & wide
    for at, value in enumerate(text):
        past = b" " * 8 + text[:at]
        first = text[:at].rfind(b" ") + 1
        previous = text[: first - 1].rfind(b" ") + 1 if first else 0
        whole = hashed(text[previous:first]) if first else 33
        pair = hashed(text[first:at]) + whole * int(bit_mixing.K2) & wide
        hashes = [((int.from_bytes(past[-k:], "little") + k) * int(bit_mixing.K3) & wide) >> 32 for k in bit_mixing.ORDERS]
        hashes.append((pair * int(bit_mixing.K1) & wide) >> 32)
        path = rank_of(code, past, value)
        for d in range(code.sizes[path]):
            z = np.float32(0)
            gate = min(d, bit_mixing.DEPTHS - 1) * bit_mixing.PLACES + min(at - first, bit_mixing.PLACES - 1)
            for i, h in enumerate(hashes):
                slot = (h + int(code.nodes[d, path]) & full) >> (32 - bit_mixing.SLOT_BITS[i])
                z += np.float32(model.weights[gate, i] * worths[i][states[bit_mixing.OFFSETS[i] + slot]])
            p = refined[gate, int(bit_mixing.bin_of(np.array([z]))[0])]
            total += math.log10(p if code.bits[d, path] else 1 - p)
    return total


def test_mixed_bits_by_hand():
    code, learner, model, states = small_learner(MIXED)
    scorer = bit_mixing.Scorer(code, model, states)
    texts = [*MIXED, b"the cat ", b"unseen words ", b"x "]
    got = np.zeros(len(texts))
    for block, who in bit_mixing.blocks_of(texts, code):
        got[who] += scorer.log10(block, len(who))
    for text, value in zip(texts, got, strict=True):
        assert abs(value - bits_by_hand(text, code, model, states)) < 1e-3 * len(text)
    assert got[4] > got[6] * 8


def test_next_bytes_are_a_distribution():
    code, learner, model, states = small_learner(MIXED)
    scorer = bit_mixing.Scorer(code, model, states)
    score = lambda t: sum(float(scorer.log10(b, len(w)).sum()) for b, w in bit_mixing.blocks_of([t], code))
    for prefix in (b"", b"the ", b"the ca", b"zzz"):
        before = score(prefix) if prefix else 0.0
        assert abs(sum(10 ** (score(prefix + bytes([c])) - before) for c in range(256)) - 1) < 1e-4


def test_tallies_leave_each_bit_out():
    counts = np.array([[0, 0], [1, 0], [2, 1], [0, 3]], dtype=np.uint32)
    state = lambda a, b: int(bit_mixing.states_of(np.array([[a, b]], dtype=np.uint32))[0])
    want = np.zeros((bit_mixing.STATES, 2))
    for zeros, ones in counts.tolist():
        for bit, n in ((0, zeros), (1, ones)):
            if n:
                want[state(zeros - (bit == 0), ones - (bit == 1)), bit] += n
    assert (bit_mixing.tallies_of(counts) == want).all()


def test_long_texts_are_cut_alike():
    code, learner, model, states = small_learner(MIXED)
    scorer = bit_mixing.Scorer(code, model, states)
    text = b"the cat sat on the mat " * 300
    whole = sum(float(scorer.log10(b, len(w)).sum()) for b, w in bit_mixing.blocks_of([text], code))
    cut = sum(float(scorer.log10(b, len(w)).sum()) for b, w in bit_mixing.blocks_of([text], code, size=1000))
    assert abs(whole - cut) < 1e-3 * abs(whole)


def test_learners_merge(spark):
    texts = [t.decode() for t in MIXED] * 3
    docs = spark.createDataFrame([(t,) for t in texts], "text string").select(F.col("text").cast("binary").alias("text")).repartition(3)
    words = language_model.word_counts(docs)
    code = bit_mixing.Code(language_model.follows(words))
    rows = {r.piece: r for r in language_model.merged(language_model.learned(docs, code)).collect()}
    bits = sum(int(code.sizes[rank_of(code, b"   " + t[:k], c)]) for t in MIXED for k, c in enumerate(t)) * 3
    for i in range(bit_mixing.CONTEXTS):
        own = [rows[n] for n, (k, _) in enumerate(language_model.pieces()) if k == i and n in rows]
        assert sum(np.frombuffer(r.tallies).sum() for r in own) == bits
    model = bit_mixing.Model.unpack(bytes(rows[language_model.MODEL].payload), np.zeros((bit_mixing.CONTEXTS, bit_mixing.STATES, 2)))
    assert model.seen == sum(map(len, MIXED)) * 3 and model.outcomes.sum() == bits


def test_mixture_beats_the_base_on_held_out_texts(spark):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    out = language_model.language_model_scores(docs).where("held_out").agg(F.sum("score").alias("score"), F.sum("base_score").alias("base")).first()
    assert out.score > out.base


def test_language_model_odd_rows(spark):
    long = "word " * 50_000
    rows = [(None, None, 1.0, "s"), (1, "", 2.0, "s"), (2, long, 3.0, "s"), (2, long, 4.0, "t"), (2, "other", 5.0, "t"), (None, "x", 6.0, "u")]
    df = spark.createDataFrame(rows, "doc_id long, text string, score double, word string")  # columns with clashing names
    out = language_model.language_model_scores(df).collect()
    assert len(out) == 6 and all(math.isfinite(r.score) for r in out)
    assert [r.score for r in out if r.n_tokens == 50_001][0] == [r.score for r in out if r.n_tokens == 50_001][1]
    assert all((r.doc_id is not None and zlib.crc32(str(r.doc_id).encode()) % 7 == 2) == r.held_out for r in out)
    untrained = language_model.fit(df, F.lit(False))[0]
    assert untrained.total == 0 and math.isfinite(untrained.score([b"a b"])[1][0])


def test_license_rules_have_keywords_of_all_their_names():
    scan = licenses.Scanner().scan
    for label, keywords, names, _ in licenses.LICENSES:
        assert all(any(k in name for k in keywords.split()) for name in names), label
    assert scan(b"Released under the GNU GPL v3")[5] == "gpl-3"
    assert scan(b"licensed under the GNU GPL version 2")[5] == "gpl-2"
    assert scan(b"licensed under the Expat License")[5] == "mit"
    assert scan(b"PSF License Version 2")[5] == "psf-2"
