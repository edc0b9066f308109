"""Token counts, packing, chat formatting, media columns: exact round trips and brute force."""

import hashlib
import random
import zlib
from collections import defaultdict

import numpy as np
import pytest
from pyspark.sql import functions as F

from wavefront.llm import bpe, chat_format, media, packing, token_counts

ODD = [None, "", " ", "\n\n", "a", "don't  stop\n\n'll", "<|endoftext|>", "x <|endoftext|><|endof", "日本語 ñandú 𝒳", "a" * 3000, " " * 500 + "x", "word " * 4000]
DOCS = "doc_id long, text string, key string, uid string, shard string, n_tokens string"


@pytest.fixture(scope="module")
def odd(spark):
    rows = [(i, t, "k", "u", "s", "n") for i, t in enumerate(ODD)] + [(None, "lost id", "k", "u", "s", "n"), (3, "\n\n", "k", "u", "s", "n")]
    return spark.createDataFrame(rows, DOCS)


@pytest.fixture(scope="module")
def library():
    from tokenizers import Tokenizer

    return Tokenizer.from_file(bpe.locate(bpe.JSON_FILE))


def test_rank_file_encodes_as_the_library(library):
    rnd = random.Random(5)
    for _ in range(400):
        text = "".join(chr(rnd.choice([rnd.randrange(32, 127), rnd.randrange(0xA0, 0x500), rnd.randrange(0x3000, 0x3100), 32, 10, 39])) for _ in range(rnd.randrange(40)))
        assert bpe.encode(text, bpe.locate(bpe.RANK_FILE)).tolist() == library.encode(text, add_special_tokens=False).ids


def test_long_white_space_is_encoded_as_the_library_does(library):
    path = bpe.locate(bpe.RANK_FILE)
    for blank in (" ", "\n", "\t ", " \n", "\u00a0", "\u3000\x85"):
        for head, tail in (("", ""), ("a", ""), ("", "b"), ("x", "1"), ("don't", "!"), ("", "<|endoftext|>y"), ("<|endoftext|>", "\x1cz"), ("q", "\u200bz")):
            text = head + blank * 5000 + tail
            assert bpe.encode(text, path).tolist() == library.encode(text, add_special_tokens=False).ids, (blank, head, tail)
    for text in (" " * 2_000_000, "x" + " " * 2_000_000 + "y", "\n" * 1_200_000 + "end"):
        assert bpe.encode(text, path).tolist() == library.encode(text, add_special_tokens=False).ids


def test_splits_and_borders_by_plain_merging():
    ranks = bpe.ranks(bpe.locate(bpe.RANK_FILE))
    counter = token_counts.counter(bpe.locate(bpe.RANK_FILE))
    tokens = {r: t for t, r in ranks.items()}

    def merged(data):
        parts = [data[i : i + 1] for i in range(len(data))]
        while len(parts) > 1:
            best = min(range(len(parts) - 1), key=lambda i: ranks.get(parts[i] + parts[i + 1], 1 << 60))
            if parts[best] + parts[best + 1] not in ranks:
                break
            parts[best : best + 2] = [parts[best] + parts[best + 1]]
        return parts

    assert all(tokens[counter.left[r]] + tokens[counter.right[r]] == t for t, r in ranks.items() if len(t) > 1)
    rnd = random.Random(9)
    short = [t for t in ranks if len(t) <= 3]
    for _ in range(20_000):
        a, b = rnd.choice(short if rnd.random() < 0.5 else list(tokens.values())[:4000]), rnd.choice(short)
        assert counter.survives(ranks[a], ranks[b]) == (merged(a + b) == [a, b]), (a, b)


def test_long_runs_take_seconds(library):
    import time

    counter = token_counts.counter(bpe.locate(bpe.RANK_FILE))
    for text in (" " * 200_000, "a" * 200_000, "\n" * 50_000 + "x" + "-" * 100_000):
        began = time.perf_counter()
        total = int(np.frombuffer(counter.deltas(text), np.int8).sum(dtype=np.int64))
        assert time.perf_counter() - began < 10 and total == len(library.encode(text, add_special_tokens=False).ids)


def test_every_prefix_count(library):
    counter = token_counts.counter(bpe.locate(bpe.RANK_FILE))
    rnd = random.Random(3)
    pool = ["'re", "'", "s", "  ", "\n", " ", "the", "ing", "1", "é", "!", "??", "<|endoftext|>", "<|", "\t", "日本", "don't", "'ll", " \n "]
    for _ in range(300):
        text = "".join(rnd.choice(pool) for _ in range(rnd.randrange(12)))
        deltas = counter.deltas(text)
        want = [len(library.encode(text[: k + 1], add_special_tokens=False).ids) for k in range(len(text))]
        assert np.cumsum(np.frombuffer(deltas, np.int8)).tolist() == want
        for budget in (0, 1, 3):
            assert token_counts.longest_prefix(deltas, budget) == max((k + 1 for k, n in enumerate(want) if n <= budget), default=0)
        assert all(token_counts.tokens_at(deltas, k + 1) == n for k, n in enumerate(want))


def test_token_counts_of_odd_rows(spark, odd, library):
    got = token_counts.budget_cuts(token_counts.prefix_counts(odd), 4).collect()
    assert len(got) == odd.count()
    for r in got:
        text = (ODD[r.doc_id] if r.doc_id is not None else "lost id") or ""
        assert r.n_tokens == len(library.encode(text, add_special_tokens=False).ids) and r.n_bytes == len(text.encode()) and len(r.deltas) == len(text)
    assert token_counts.prefix_counts(odd.limit(0)).count() == 0


def check_packing(rows, texts, library, capacity):
    by_doc, by_bin = defaultdict(list), defaultdict(list)
    for r in rows:
        by_doc[r.doc_id].append(r)
        by_bin[r.sequence_id].append(r)
    for doc, text in texts.items():
        ids = [*library.encode(text or "", add_special_tokens=False).ids, 2]
        parts = sorted(by_doc[doc], key=lambda r: r.piece)
        assert [p.piece for p in parts] == list(range(len(parts))) and sum(p.length for p in parts) == len(ids)
        assert all(p.length == capacity for p in parts[1:])
        for p in parts:
            assert p.ids_crc32 == zlib.crc32(np.array(ids[p.start : p.start + p.length], "<u4").tobytes())
    for parts in by_bin.values():
        at = 0
        for p in sorted(parts, key=lambda r: r.offset):
            assert p.offset == at
            at += p.length
        assert at <= capacity


def test_packing_is_whole(spark, tiny, library):
    docs = spark.read.parquet(f"{tiny}/documents.parquet")
    rows = packing.query(spark, tiny).collect()
    check_packing(rows, {r.doc_id: r.text for r in docs.collect()}, library, 1024)
    used = len({r.sequence_id for r in rows})
    assert used <= 1.05 * -(-sum(r.length for r in rows) // 1024) + 1


def test_packing_of_odd_rows(spark, odd, library):
    unique = odd.dropDuplicates(["doc_id"])
    check_packing(packing.pack(unique, capacity=64).collect(), {**dict(enumerate(ODD)), None: "lost id"}, library, 64)
    assert packing.pack(odd).count() >= odd.count() and packing.pack(odd.limit(0)).count() == 0


@pytest.mark.parametrize("seed", range(6))
def test_pack_lengths(seed):
    rnd = np.random.default_rng(seed)
    lengths = rnd.integers(1, 1024, 1500) if seed % 2 else np.minimum(rnd.geometric(1 / 150, 1500), 1023)
    sequence, offset = packing.pack_lengths(lengths)
    filled = np.bincount(sequence, lengths)
    assert filled.max() <= 1024 and len(filled) <= 1.04 * lengths.sum() / 1024 + max(0, (lengths > 512).sum() - lengths.sum() / 1024) + 2
    assert packing.pack_lengths(np.zeros(0, int))[0].size == 0
    rounded = packing.linear_groups(lengths, 16)
    assert (rounded >= lengths).all() and len(set(rounded.tolist())) <= 16


@pytest.mark.parametrize("n", (50, 1500))
def test_pack_lengths_five_to_a_sequence(n):
    for lengths in (np.full(n, 200), np.random.default_rng(n).integers(193, 205, n)):
        filled = np.bincount(packing.pack_lengths(lengths)[0], lengths)
        assert filled.max() <= 1024 and len(filled) == -(-n // 5)


def best_fit_count(lengths, capacity=1024):
    rooms = []
    for x in sorted(lengths, reverse=True):
        fits = [r for r in rooms if r >= x]
        if fits:
            rooms.remove(min(fits))
            rooms.append(min(fits) - x)
        else:
            rooms.append(capacity - x)
    return len(rooms)


@pytest.mark.parametrize("low,high", [(1, 1024), (193, 205), (200, 700), (340, 520), (513, 600), (1, 300)])
def test_packing_against_the_bound_and_plain_best_fit(low, high):
    lengths = np.random.default_rng(low).integers(low, high, 3000)
    used = int(packing.pack_lengths(lengths)[0].max()) + 1
    assert -(-int(lengths.sum()) // 1024) <= used <= 1.01 * best_fit_count(lengths.tolist())


def test_linear_program_meets_brute_force():
    """On few sizes the fractional optimum is found: no mix of patterns prices better, and all counts are served."""
    import itertools

    rnd = np.random.default_rng(2)
    for _ in range(20):
        sizes = np.sort(rnd.choice(np.arange(200, 900), 5, replace=False))
        counts = rnd.integers(5, 60, 5)
        found = packing.fewest_sequences(sizes, counts, 1024)
        served = sum(often * pattern for pattern, often in found)
        assert (served >= counts - 1e-6).all() and all((pattern * sizes).sum() <= 1024 for pattern, _ in found)
        total = sum(often for _, often in found)
        patterns = [p for n in range(1, 6) for c in itertools.combinations_with_replacement(range(5), n) if sizes[list(c)].sum() <= 1024 for p in [np.bincount(c, minlength=5)]]
        # weak duality: prices that no pattern exceeds bound the optimum from below
        basis = np.array([p for p, _ in found], float).T
        prices = np.maximum(np.linalg.solve(basis.T, np.ones(5)), 0)
        prices /= max(1.0, max(p @ prices for p in patterns))
        assert total <= counts @ prices + 1e-6


def test_freed_room_is_filled():
    left = {300: 1, 250: 1, 200: 3}
    kept, need = packing._affordable([300, 250, 250], left, 1024)
    assert all(need[s] <= left[s] for s in kept) and sum(kept) == 950


def test_template_language():
    def render(source, **names):
        return "".join(t for t, _ in chat_format.renderer(chat_format.fold(chat_format.parse(source)))(names))

    assert render("{% for x in xs %}{% if loop.first %}[{% elif loop.last %}]{% else %},{% endif %}{{ x.a }}{% endfor %}", xs=[{"a": 1}, {"a": 2}, {"a": 3}]) == "[1,2]3"
    assert render("{% set y = 'a' ~ b %}{{ y | upper }}{# gone #}{{ 1 + 2 }}{{ none }}", b="c") == "AC3"
    assert render("{% if not x and 'k' in y %}yes{% endif %}", x=False, y="ok") == "yes"
    assert chat_format.fold(chat_format.parse("a{{ 'b' }}{% if true %}c{% else %}d{% endif %}")) == [("text", "abc")]
    assert render("{{ x.upper }}{{ x['__class__'] }}", x="s") == ""
    for bad in ("{{ x.__class__ }}", "{{ x() }}", "{% for %}", "{% if x %}", "{{ 1 | evil }}", "{% import os %}", "{{ }}", "{{ (1 }}"):
        with pytest.raises(chat_format.TemplateError):
            chat_format.parse(bad)


def test_escapes_are_reversible():
    for text in ("<|im_end|>", "\\<|", "\\\\<\\|", "a\nb\\", "<<||>>", ""):
        assert chat_format.unescape(chat_format.escape(text)) == text and "<|" not in chat_format.escape(text)
        assert chat_format.unescape(chat_format.escape_line(text)) == text


def test_conversations_come_back(spark):
    turns = [(1, 1, "assistant", "hi <|im_end|>"), (1, 0, "user", None), (2, None, None, "x"), (2, 5, "assistant", "y\\"), (None, 0, "us\ner", "z"), (1, 1, "assistant", "hi <|im_end|>"), (1, 2, "assistant", "")]
    df = spark.createDataFrame([(*t, "extra") for t in turns], "conv_id long, turn long, role string, text string, piece string")
    got = {r.conv_id: r for r in chat_format.read_back(df).collect()}
    for conv in (1, 2, None):
        mine = sorted(((t[1] is not None, t[1] or 0, t[2] or "", t[3] or "") for t in turns if t[0] == conv))
        loss = "".join(t for _, _, role, t in mine if role == "assistant")
        assert got[conv].turns_sha256 == hashlib.sha256("".join(f"{r}\n{t}\n" for _, _, r, t in mine).encode()).hexdigest()
        assert (got[conv].n_turns, got[conv].loss_chars, got[conv].loss_sha256) == (len(mine), len(loss), hashlib.sha256(loss.encode()).hexdigest())
        text = "".join(r.text for r in chat_format.format_turns(df).where(F.col("conv_id").eqNullSafe(F.lit(conv))).orderBy("piece").collect())
        assert len(text) == got[conv].formatted_chars
    assert chat_format.read_back(df.limit(0)).count() == 0


@pytest.mark.parametrize("mode", [media.XIPH, media.FIXED, media.EBML_LACING, media.NO_LACING])
def test_lacing(mode):
    frames = [b"a" * 300, b"b" * 5, b"c" * 255, b"d" * 70] if mode in (media.XIPH, media.EBML_LACING) else [b"x" * 9] * (4 if mode == media.FIXED else 1)
    body = media.laced(frames, mode)
    sizes, at = media.lace_sizes(body, 0, len(body), mode)
    assert sizes == [len(f) for f in frames] and body[at:] == b"".join(frames)


@pytest.mark.parametrize("mode", [media.XIPH, media.FIXED, media.EBML_LACING])
def test_media_round_trip(mode):
    rnd = random.Random(1)
    for n in (0, 1, 191, 192, 193, 5000, 300_000):
        payload = media.padded(bytes(rnd.randrange(256) for _ in range(n)))
        data = media.store(payload, mode)
        parsed = media.parse(data)
        assert media.samples(data, parsed) == payload and len(payload) % 192 == 0 and payload
        assert [p[1] for p in parsed.packets] == [24 * k for k in range(len(parsed.packets))]
        assert len(parsed.cues) == parsed.clusters and all(data[at : at + 4] == media.CLUSTER.to_bytes(4, "big") for _, _, at in parsed.cues)
        assert parsed.tracks[1]["codec"] == "A_PCM/INT/LIT" and parsed.doc_type == "matroska"


def unknown(ident, body):
    return ident.to_bytes((ident.bit_length() + 7) // 8, "big") + b"\x01" + b"\xff" * 7 + body


def test_live_files_of_unknown_sizes():
    payload = bytes(range(192)) * 1500
    head, rest = media.store(payload).split(media.SEGMENT.to_bytes(4, "big"), 1)
    known = media.parse(media.store(payload))
    clusters = b"".join(unknown(media.CLUSTER, media.number(media.CLUSTER_TIME, 24 * k) + media.block(1, 0, [payload[192 * k : 192 * k + 192]], media.NO_LACING)) for k in range(1500))
    tracks = rest[rest.index(media.TRACKS.to_bytes(4, "big")) : rest.index(media.CLUSTER.to_bytes(4, "big"))]
    cues = media.element(media.CUES, media.element(media.CUE_POINT, media.number(media.CUE_TIME, 5)))
    live = head + unknown(media.SEGMENT, tracks + clusters + cues)
    parsed = media.parse(live)
    assert media.samples(live, parsed) == payload == media.samples(media.store(payload), known)
    assert parsed.clusters == 1500 and parsed.tracks == known.tracks and len(parsed.cues) == 1
    assert [p[1] for p in parsed.packets] == [24 * k for k in range(1500)] and [p[4] for p in parsed.packets] == list(range(1500))


def test_random_damage_raises_only_media_errors():
    rnd = random.Random(11)
    for mode in (media.NO_LACING, media.XIPH, media.FIXED, media.EBML_LACING):
        whole = media.store(bytes(rnd.randrange(256) for _ in range(192 * 40)), media.FIXED)
        whole = whole + media.element(media.CLUSTER, media.block(1, 0, [b"a" * 300, b"bc", b"d" * 40] if mode not in (media.NO_LACING, media.FIXED) else [b"x"] * (3 if mode else 1), mode))
        for _ in range(1500):
            data = bytearray(whole)
            for _ in range(rnd.randrange(1, 6)):
                data[rnd.randrange(min(len(data), 400)) if rnd.random() < 0.7 else rnd.randrange(len(data))] = rnd.randrange(256)
            try:
                media.parse(bytes(data[: rnd.randrange(len(data)) if rnd.random() < 0.3 else len(data)]))
            except media.MediaError:
                pass


def test_sizes_and_damage():
    for n in (0, 1, 126, 127, 128, 16382, 16383, 2**21, 2**40):
        assert media.read_size(media.size_code(n), 0) == (n, len(media.size_code(n)))
    assert media.read_size(b"\xff", 0) == (None, 1)
    data = media.store(media.padded(b"hello"))
    for bad in (b"", b"\x00" * 20, data[:60], data[:-3], b"plain text"):
        with pytest.raises(media.MediaError):
            media.parse(bad)


def test_media_columns(spark, odd):
    got = media.round_trips(odd).collect()
    for r in got:
        raw = ((ODD[r.doc_id] if r.doc_id is not None else "lost id") or "").encode()
        want = raw + b" " * (-len(raw) % 192 if raw else 192)
        assert (r.n_bytes, r.payload_bytes, r.payload_sha256, r.tail_crc32) == (len(raw), len(want), hashlib.sha256(want).hexdigest(), zlib.crc32(want[-16:]))
    stored = media.media_column(odd)
    table = media.packets(stored).where("doc_id = 11").orderBy("packet").collect()
    data = stored.where("doc_id = 11").first().media
    assert b"".join(bytes(data[p.first_byte : p.first_byte + p.n_bytes]) for p in table).rstrip() == ("word " * 4000).encode().rstrip()
    assert media.round_trips(odd.limit(0)).count() == 0 and media.packets(stored.limit(0)).count() == 0
