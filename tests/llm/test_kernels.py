"""Kernels of the training-data operators without Spark: round trips and brute force."""

from __future__ import annotations

import itertools
import random
import zlib
from collections import Counter

import numpy as np
import pytest

from subspace.llm import bpe_rounds, hyper_lang, jaccard_join, ogg_media, online_packing, pivot_index, role_repair, warc_zstd

TEXTS = ["", "a", " ", "it's the end\n\n  of\tit", "été naïve", "日本語のテキスト", "x" * 300, "aaaa" * 50, "<|endoftext|>a<|endoftext|>", "😀 emoji 👩‍👩‍👧", "\x00\x1c\u00a0\u3000", "1234 5678.90", "a  b   c    ", "don't we'll I'd"]


def test_bpe_equals_the_library():
    from tokenizers import Tokenizer

    library = Tokenizer.from_file(bpe_rounds.default_path())
    vocab = bpe_rounds.vocabulary(bpe_rounds.read_vocabulary(bpe_rounds.default_path()))
    encoder = bpe_rounds.Encoder(vocab)
    r = random.Random(4)
    texts = TEXTS + ["".join(r.choice("abc'stlm 12\n\té中<|endoftext|>!\u00a0") for _ in range(r.randrange(40))) for _ in range(800)]
    got = [np.frombuffer(x, "<u4") for x in encoder.encode(texts)]
    for text, ids in zip(texts, got, strict=True):
        assert ids.tolist() == library.encode(text, add_special_tokens=False).ids, text
        assert vocab.decode(ids).decode() == library.decode(ids.tolist(), skip_special_tokens=False)


def test_bpe_table_stays_bounded_and_long_texts_are_cut_in_runs(monkeypatch):
    monkeypatch.setattr(bpe_rounds, "KEPT_WORDS", 50)
    monkeypatch.setattr(bpe_rounds, "RUN_WORDS", 20)
    vocab = bpe_rounds.vocabulary(bpe_rounds.read_vocabulary(bpe_rounds.default_path()))
    small, plain = bpe_rounds.Encoder(vocab), bpe_rounds.Encoder(vocab)
    texts = [" ".join(f"w{i}é{j}" for j in range(40)) for i in range(30)] + ["y" * 5000]
    monkeypatch.setattr(bpe_rounds, "KEPT_WORDS", 50)
    got = [small.encode([t])[0] for t in texts]
    monkeypatch.setattr(bpe_rounds, "RUN_WORDS", 10**6)
    assert got == plain.encode(texts)
    assert len(small.known) < 500


def test_bpe_decodes_broken_bytes():
    vocab = bpe_rounds.vocabulary(bpe_rounds.read_vocabulary(bpe_rounds.default_path()))
    ids = np.frombuffer(bpe_rounds.Encoder(vocab).encode(["日"])[0], "<u4")
    from tokenizers import Tokenizer

    assert vocab.decode(ids[:1]).decode() == Tokenizer.from_file(bpe_rounds.default_path()).decode(ids[:1].tolist(), skip_special_tokens=False)


def crc_by_bits(data: bytes) -> int:
    value = 0
    for byte in data:
        value ^= byte << 24
        for _ in range(8):
            value = (value << 1) ^ 0x104C11DB7 if value & 0x80000000 else value << 1
    return value & 0xFFFFFFFF


def test_ogg_checksum():
    for data in (b"", b"OggS", bytes(range(256))):
        assert ogg_media.ogg_crc(data) == crc_by_bits(data)


@pytest.mark.parametrize("size", [0, 1, 64, 254, 255, 256, 4096, 65024, 65025, 65026, 300_000])
def test_ogg_round_trip(size):
    payload = random.Random(size).randbytes(size + (-size % 64 if size else 64))
    streams, damaged = ogg_media.read_container(ogg_media.write_container(payload, size))
    samples, sound, rate, about = ogg_media.payload_of(streams)
    assert samples == payload and damaged == 0 and len(streams) == 2 and about["n_bytes"] == size
    stamps = [t for t in sound.timestamps_us(rate) if t is not None]
    assert stamps == sorted(stamps) and stamps[-1] == len(payload) * 1_000_000 // 8000


@pytest.mark.parametrize("length", [0, 1, 254, 255, 510, 70_000])
def test_ogg_packets_of_any_length_come_back(length):
    writer = ogg_media.StreamWriter(9)
    packets = [b"head", bytes(length), b"x" * 255, b"tail"]
    data = b"".join([*itertools.chain.from_iterable(writer.packet(p, i) for i, p in enumerate(packets)), writer.page(ogg_media.LAST)])
    streams, damaged = ogg_media.read_container(data)
    assert streams[9].packets == packets and not damaged and streams[9].ended


def test_ogg_damage_is_found_and_survived():
    payload = random.Random(1).randbytes(200_000 - 200_000 % 64)
    media = bytearray(ogg_media.write_container(payload, len(payload)))
    media[100_000] ^= 1
    streams, damaged = ogg_media.read_container(bytes(media))
    samples, sound, rate, about = ogg_media.payload_of(streams)
    assert damaged >= 1 and samples != payload and sound.gaps >= 1
    assert ogg_media.read_container(b"no container at all") == ({}, 0)
    assert ogg_media.read_container(media[:10])[1] == 1


def test_warc_records_and_frames():
    payloads = [b"", b"<html>" + b"a" * 500, random.Random(2).randbytes(200_000)] + [f"<p>page {i} {'word ' * (i % 40)}</p>".encode() for i in range(200)]
    writer = warc_zstd.ArchiveWriter([p for p in payloads if p][:64])
    assert writer.dictionary is not None
    for i, p in enumerate(payloads):
        writer.add(warc_zstd.build_record(i, f"http://x/{i}", p, None if i else 7))
    archive = writer.take()
    records = [warc_zstd.parse_record(r) for r in warc_zstd.read_frames(archive)]
    assert [r["payload"] for r in records[1:]] == payloads[1:]
    assert records[0]["type"] == "revisit" and records[0]["length"] == 0
    import zstandard

    reader = zstandard.ZstdDecompressor(dict_data=writer.dictionary)
    assert len(reader.decompress(archive[len(writer.dictionary.as_bytes()) + 8 :][: warc_zstd.frame_end(memoryview(archive), 8 + len(writer.dictionary.as_bytes())) - 8 - len(writer.dictionary.as_bytes())])) > 100
    # the dictionary may itself be compressed
    packed = zstandard.ZstdCompressor().compress(writer.dictionary.as_bytes())
    again = warc_zstd.struct.pack("<II", warc_zstd.SKIPPABLE, len(packed)) + packed + archive[8 + len(writer.dictionary.as_bytes()) :]
    assert len([warc_zstd.parse_record(r) for r in warc_zstd.read_frames(again)]) == len(payloads)


def test_warc_damage_becomes_errors():
    good = warc_zstd.build_record(1, "http://x/", b"payload", None)
    bad = [good[:-1], good.replace(b"payload", b"paYload"), good.replace(b"WARC-Date", b"Other"), b"WARC/1.1\r\n\r\n", good.replace(b"WARC/1.1", b"HTTP/1.1")]
    for raw in bad:
        with pytest.raises(ValueError):
            warc_zstd.parse_record(raw)
    writer = warc_zstd.ArchiveWriter([])
    writer.add(good)
    archive = writer.take()
    assert [type(x) for x in warc_zstd.read_frames(archive[:-3])] == [ValueError]
    assert [type(x) for x in warc_zstd.read_frames(b"garbage!")] == [ValueError]
    assert not list(warc_zstd.read_frames(b""))


def test_language_vectors():
    texts = ["the cat", "THE  CAT!", None, "123 !?", "a", "the cat " * 1000]
    vectors = hyper_lang.bundle_texts(texts, 256)
    assert (vectors[0] == vectors[1]).all() and not vectors[2].any() and not vectors[3].any() and vectors[4].any()
    # a trigram's vector binds the rotated vectors of its letters
    own = {c: hyper_lang.letter_vector(ord(c), 256).astype(int) for c in "the ca"}
    padded, want = " the cat ", np.zeros(256)
    for a, b, c in zip(padded, padded[1:], padded[2:], strict=False):
        want += np.roll(own[a], 2) * np.roll(own[b], 1) * own[c]
    assert (vectors[0] == want).all()


def test_language_slices_do_not_change_a_text(monkeypatch):
    text = "Ein langer  Text, mit 12 Zahlen — und   Zeichen. " * 50
    whole = hyper_lang.bundle_texts([text], 128)
    monkeypatch.setattr(hyper_lang, "SLICE_CHARS", 37)
    monkeypatch.setattr(hyper_lang, "BLOCK_TRIGRAMS", 5)
    assert (hyper_lang.bundle_texts([text], 128) == whole).all()


def test_band_choice_reaches_the_target():
    bands, rows = jaccard_join.choose_bands(0.8, 0.9999, 128)
    assert bands * rows <= 128 and jaccard_join.recall(0.8, bands, rows) >= 0.9999
    with pytest.raises(ValueError):
        jaccard_join.choose_bands(0.1, 0.999999, 4)


def test_signatures_estimate_similarity():
    r, keys = random.Random(3), jaccard_join.signature_keys(120)
    caught = 0
    for _ in range(200):
        common, own = [r.getrandbits(63) for _ in range(80)], [[r.getrandbits(63) for _ in range(10)] for _ in range(2)]
        a, b = (jaccard_join.band_hashes(np.unique(np.array(common + x, np.uint64)), 24, 5, keys) for x in own)
        caught += bool((a == b).any())
    assert caught == 200


def test_links_within_blocks_equal_brute_force():
    r = np.random.default_rng(5)
    sets = [np.unique(r.integers(0, 40, r.integers(1, 30)).astype(np.uint64)) for _ in range(60)] + [np.empty(0, np.uint64)]
    left, right = np.arange(0, 40), np.arange(20, 61)
    got = jaccard_join.links_within(sets, left, right, 0.5)
    for i, a in enumerate(left):
        for j, b in enumerate(right):
            union = len(set(sets[a]) | set(sets[b]))
            assert got[i, j] == bool(union and len(set(sets[a]) & set(sets[b])) / union >= 0.5 and len(set(sets[a]) & set(sets[b])))


def all_repairs(owns):
    """Cheapest cost by trying every labelling and every way."""
    best = {role_repair.START: 0}
    for own in owns:
        new = {}
        for state, cost in best.items():
            for label in (1, 2, 3):
                ways = [0] if (state, label) in role_repair.LEGAL else []
                ways += [role_repair.MERGE] if state == label else []
                ways += [role_repair.INSERT for x in (1, 2, 3) if (state, x) in role_repair.LEGAL and (x, label) in role_repair.LEGAL]
                if ways:
                    total = cost + min(ways) + role_repair.RELABEL * (label != own)
                    new[label] = min(total, new.get(label, 10**9))
        best = new
    return min(cost + role_repair.ENDING[s] for s, cost in best.items())


def test_role_repair_is_cheapest_and_legal():
    for n in (1, 2, 3, 4):
        for owns in itertools.product(range(4), repeat=n):
            turns = list(role_repair.render(list(owns), ["t"] * n, role_repair.START, None))
            assert sum(t[3] for t in turns) == all_repairs(owns)
            text = "".join(t[4] for t in turns)
            roles = [x.split("\n")[0] for x in text.split(role_repair.OPEN)[1:]]
            states = [role_repair.START, *(role_repair.ROLES.index(x) + 1 for x in roles)]
            assert all(step in role_repair.LEGAL for step in itertools.pairwise(states)) and roles[-1] == "assistant"
            assert text.count(role_repair.CLOSE) == len(roles)


def test_role_repair_by_runs_equals_the_whole():
    r = random.Random(6)
    for _ in range(150):
        owns = [r.randrange(4) for _ in range(r.randint(2, 25))]
        whole = role_repair.walk(owns, role_repair.START, role_repair.ENDING)
        cuts = sorted(r.sample(range(1, len(owns)), r.randint(1, min(4, len(owns) - 1))))
        runs = [owns[a:b] for a, b in itertools.pairwise([0, *cuts, len(owns)])]
        ends = role_repair.join_runs([role_repair.summary(x) for x in runs])
        got = [t[0] for run, (entry, end) in zip(runs, ends, strict=True) for t in role_repair.render(run, [""] * len(run), entry, end)]
        assert got == whole


def test_packing_places_every_id_once():
    r = random.Random(7)
    for windows in (1, 3, 16):
        out = []
        packer = online_packing.Packer(out.append, 64, windows)
        docs = [np.arange(r.choice([1, 5, 40, 63, 64, 65, 200])).astype("<u4") for _ in range(200)]
        for i, ids in enumerate(docs):
            packer.place(online_packing.Piece(i, 0, ids.tobytes(), len(ids)))
            assert len(packer.open) <= windows
        last = packer.merge()
        assert last.used < 64 and all(w.used == 64 == sum(map(len, w.pieces)) for w in out)
        tail = list(online_packing.power_of_two_windows(last))
        assert all(w.used & (w.used - 1) == 0 for w in tail) and sum(w.used for w in tail) == last.used
        seen = Counter()
        for w in out + tail:
            for p in w.pieces:
                ids = np.frombuffer(p.ids, "<u4")
                assert (ids == docs[p.doc_id][p.start : p.start + len(ids)]).all()
                seen.update((p.doc_id, p.start + j) for j in range(len(ids)))
        assert len(seen) == sum(map(len, docs)) and set(seen.values()) == {1}


def test_footrule_by_files_equals_its_definition():
    r = np.random.default_rng(2)
    lists = np.stack([r.permutation(20)[:8] for _ in range(50)]).astype(np.int16)
    files = pivot_index.InvertedFiles(lists, 20)
    for query in lists[:10]:
        place = {p: i for i, p in enumerate(query)}
        want = []
        for posted in lists:
            other = {p: i for i, p in enumerate(posted)}
            want.append(sum(abs(place.get(p, 8) - other.get(p, 8)) for p in {*place, *other}))
        assert files.footrule(query).tolist() == want


def test_crc_of_ids_is_of_little_endian_words():
    assert zlib.crc32(np.array([1, 2], "<u4").tobytes()) == zlib.crc32(b"\1\0\0\0\2\0\0\0")
