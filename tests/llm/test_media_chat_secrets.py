"""GIF, chat and secret operators against plain versions."""

import hashlib
import random
import re
import struct
import zlib

import numpy as np
import pytest

from lexassoc.llm import chat_format, media_gif, secret_scan


def test_lzw_round_trip():
    rng = random.Random(1)
    for n in (1, 2, 255, 256, 3838, 3839, 3840, 5000, 60_000):
        for data in (rng.randbytes(n), bytes(n), b"abc" * n, bytes(rng.choices(b"abcdefgh ", k=n))):
            assert media_gif.lzw_decode(media_gif.lzw_encode(data)) == data


def _deferred(data, size):
    """LZW that keeps its full table to the end."""
    table, value, bits, width = {bytes([i]): i for i in range(1 << size)}, 1 << size, size + 1, size + 1
    top, now = (1 << size) + 2, b""
    for k in [*data, None]:
        if k is not None and now + bytes([k]) in table:
            now += bytes([k])
            continue
        value, bits = value | table[now] << bits, bits + width
        if k is not None:
            if top < 4096:
                table[now + bytes([k])] = top
                top += 1
                width = max(width, (top - 1).bit_length())
            now = bytes([k])
    if top < 4096 and (top + 1 - 1).bit_length() > width:
        width += 1
    return (value | ((1 << size) + 1) << bits).to_bytes((bits + width + 7) // 8, "little")


@pytest.mark.parametrize("size", [2, 4, 8])
def test_lzw_without_clear_codes(size):
    data = bytes(x & ((1 << size) - 1) for x in random.Random(2).randbytes(60_000))
    assert media_gif.lzw_decode(_deferred(data, size), size) == data


def test_store_texts(spark):
    texts = [None, "", "a", "é" * 64, "x" * 128, "same", "same", "long text " * 20_000]
    df = spark.createDataFrame([(i, t, 5) for i, t in enumerate(texts)], "doc_id long, text string, n_bytes int")
    got = {r["doc_id"]: r for r in media_gif.store_texts(df).collect()}
    for i, t in enumerate(texts):
        raw = (t or "").encode()
        payload = raw + b"\0" * (-len(raw) % 64 or (0 if raw else 64))
        r = got[i]
        assert (r["n_bytes"], r["payload_bytes"], r["payload_sha256"]) == (len(raw), len(payload), hashlib.sha256(payload).hexdigest())
        assert r["tail_crc32"] == zlib.crc32(payload[-64:])
        counts = np.bincount([b >> 6 << 4 | b >> 6 << 2 | b >> 6 for b in payload], minlength=64).tolist()
        assert [f.asDict() for f in r["frames"]] == [{"start_ms": 0, "delay_ms": 100, "width": 64, "height": len(payload) // 64, "histogram": counts}]
        assert f"mean={sum(payload) / len(payload):.4f};" in r["feature"] and len(r["media_sha256"]) == 64
    assert got[5][1:] == got[6][1:] and got[0][1:] == got[1][1:]
    assert media_gif.store_texts(df.filter("doc_id < 0")).isEmpty()


def test_tall_payloads_take_frames(monkeypatch):
    monkeypatch.setattr(media_gif, "MAX_ROWS", 3)
    payload = bytes(range(256)) * 2
    frames = media_gif.decode(media_gif.encode_payload(payload))
    assert [f.indices.shape for f in frames] == [(3, 64), (3, 64), (2, 64)] and b"".join(f.indices.tobytes() for f in frames) == payload


def small_gif(frames, size=(2, 2)):
    """frames: (delay in 10 ms, disposal, transparent or None, left, top, w, h, flags, indices) over a palette of 4."""
    palette = bytes([0, 0, 0, 255, 0, 0, 0, 255, 0, 0, 0, 255])
    out = [b"GIF89a", struct.pack("<HHBBB", *size, 0x81, 0, 0), palette]
    for delay, disposal, clear, left, top, w, h, flags, data in frames:
        out.append(b"\x21\xf9\x04" + struct.pack("<BHB", disposal << 2 | (clear is not None), delay, clear or 0) + b"\0")
        out.append(b"\x2c" + struct.pack("<HHHHB", left, top, w, h, flags))
        codes = [4, *(c for x in data for c in (x, 4)), 5]  # a clear code after each sample keeps the width at 3
        bits = "".join(format(c, "03b")[::-1] for c in codes)
        packed = bytes(int(bits[k : k + 8].ljust(8, "0")[::-1], 2) for k in range(0, len(bits), 8))
        out.append(b"\x02" + bytes([len(packed)]) + packed + b"\0")
    return b"".join([*out, b"\x3b"])


def colours(frame):
    return [[tuple(map(int, p)) for p in row] for row in frame.canvas]


K, R, G, B = (0, 0, 0), (255, 0, 0), (0, 255, 0), (0, 0, 255)


def test_disposal_and_transparency():
    data = small_gif([(5, 1, None, 0, 0, 2, 2, 0, [1, 1, 1, 1]), (7, 2, 3, 0, 0, 2, 1, 0, [2, 3]), (1, 3, None, 1, 1, 1, 1, 0, [3]), (1, 0, 0, 0, 0, 1, 1, 0, [0])])
    frames = media_gif.decode(data)
    assert [f.delay_ms for f in frames] == [50, 70, 10, 10]
    assert colours(frames[0]) == [[R, R], [R, R]]
    assert colours(frames[1]) == [[G, R], [R, R]]  # 3 is clear there
    assert colours(frames[2]) == [[K, K], [R, B]]  # the last region went back to the ground
    assert colours(frames[3]) == [[K, K], [R, R]]  # and this one to what was before; 0 is clear
    rows = media_gif.decode(small_gif([(1, 0, None, 0, 0, 1, 4, 0x40, [0, 2, 1, 3])], (1, 4)))
    assert rows[0].indices.ravel().tolist() == [0, 1, 2, 3]
    assert media_gif.histogram(frames[0].canvas)[48] == 4


def test_frame_table(spark):
    data = small_gif([(5, 1, None, 0, 0, 2, 2, 0, [1, 1, 1, 1]), (7, 2, 3, 0, 0, 2, 1, 0, [2, 3])])
    df = spark.createDataFrame([(1, bytearray(data)), (2, None), (3, bytearray(b"GIF89a"))], "doc_id long, media binary")
    got = media_gif.frame_table(df).orderBy("doc_id", "frame").collect()
    assert [(r["doc_id"], r["frame"], r["start_ms"]) for r in got[:2]] == [(1, 0, 0), (1, 1, 50)]
    assert [r["frame"] for r in got[2:]] == [None, None] and all(r["error"] for r in got[2:])


def brute_maximal(turns):
    convs = {}
    for c, t, r, x in turns:
        convs.setdefault(c, set()).add((t, r, x))
    key = lambda v: tuple((k is not None, k or (0 if i == 0 else "")) for i, k in enumerate(v))
    lists = {c: [(r, x) for _, r, x in sorted(v, key=key)] for c, v in convs.items()}
    order = sorted(lists, key=lambda c: (c is not None, c or 0))
    kept = []
    for c in order:
        longer = any(len(o) > len(lists[c]) and o[: len(lists[c])] == lists[c] for o in lists.values())
        if not longer and not any(lists[d] == lists[c] for d in order[: order.index(c)]):
            kept.append(c)
    return {c: "".join(f"<|im_start|>{r or ''}\n{x or ''}<|im_end|>\n" for r, x in lists[c]) for c in kept}


def test_chat_equals_brute_force(spark):
    rng = random.Random(7)
    rows = []
    for c in range(150):
        for t in range(rng.randint(1, 5)):
            rows.append((c, t, rng.choice(["user", "assistant"]), rng.choice(["a", "b", None, ""])))
    rows += [(950, None, "user", "null"), (950, -1, "user", "minus"), (950, 0, "user", "nought"), (951, None, "b", None), (951, None, "a", "x"), (951, -600, "a", "y")]
    rows += [(c, t, "user", "a") for c in range(200, 230) for t in range(4)] + rows[:9] + [(None, 0, None, "q"), (900, None, "user", "x"), (901, 3, "user", "u"), (901, 3, "user", "v")]
    df = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string").withColumn("block", chat_format.F.lit("clash")).repartition(3)
    got = {r["conv_id"]: r["rendered"] for r in chat_format.render(df).collect()}
    assert got == brute_maximal(rows)
    assert chat_format.render(df.filter("conv_id = -1")).isEmpty()


def test_long_conversations_come_in_blocks(spark, monkeypatch):
    monkeypatch.setattr(chat_format, "BLOCK", 4)
    rows = [(1, t, "user", f"t{t}") for t in range(11)] + [(2, t, "user", f"t{t}") for t in range(9)] + [(3, t, "user", f"t{t}") for t in range(11)]
    got = chat_format.render(spark.createDataFrame(rows, "conv_id long, turn long, role string, text string")).orderBy("first_pos").collect()
    assert [(r["conv_id"], r["first_pos"], r["block_turns"], r["n_turns"], r["n_copies"]) for r in got] == [(1, 1, 4, 11, 2), (1, 5, 4, 11, 2), (1, 9, 3, 11, 2)]
    assert "".join(r["rendered"] for r in got).count("<|im_start|>") == 11 and [r["part"] for r in got] == [0, 1, 2]


def test_blocks_hold_so_many_turns_whatever_their_numbers(spark):
    rows = [(1, t * 1000 - 150_000, "user", f"t{t}") for t in range(300)] + [(2, None, "user", f"{t:03d}" + "x" * 5000) for t in range(260)]
    got = chat_format.render(spark.createDataFrame(rows, "conv_id long, turn long, role string, text string")).orderBy("conv_id", "part").collect()
    assert [(r["conv_id"], r["part"], r["first_pos"], r["block_turns"]) for r in got] == [(1, 0, 1, 256), (1, 1, 257, 44), (2, 0, 1, 256), (2, 1, 257, 4)]
    assert "".join(r["rendered"] for r in got[:2]) == "".join(f"<|im_start|>user\nt{t}<|im_end|>\n" for t in range(300))


ASSIGN = re.compile(r"""((?:[Pp][Aa][Ss][Ss][Ww][Oo][Rr][Dd]|[Pp][Aa][Ss][Ss][Ww][Dd]|[Ss][Ee][Cc][Rr][Ee][Tt]|[Tt][Oo][Kk][Ee][Nn]|[Aa][Pp][Ii]_?[Kk][Ee][Yy]))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""")


def brute_spans(text):
    text = text or ""
    out = [(m.start(), 0, f"assign:{m.start()}:{m.end()}") for m in ASSIGN.finditer(text) if len(m[2]) >= 6]
    out += [(m.start(), 1, f"access:{m.start()}:{m.end()}") for m in re.finditer("AKIA[A-Z0-9]+", text) if len(m[0]) >= 20]
    out += [(m.start(), 2, f"hex:{m.start()}:{m.end()}") for m in re.finditer("[0-9a-f]+", text) if len(m[0]) >= 24]
    return ",".join(x for _, _, x in sorted(out)), [sum(k == i for _, k, _ in out) for i in range(3)]


@pytest.fixture(scope="module")
def secrets(spark):
    rng = random.Random(5)
    bits = ["password", "Token", "api_key", "APIKEY", "secret", "passwd", "=", ":", " ", '"', "'", "hunter22", "AKIA", "ABCDEFGHIJKLMNOP", "0123456789abcdef", "deadbeefdeadbeef", "é", "😀", "\n", "x.y/z", "K"]
    texts = [None, "", "token: token: abcdefgh", "é😀 " + "a1" * 15, "AKIA" * 9, "x" * 40_000 + " password=abcdef1", ("token=" + "a" * 8 + " ") * 700, *["".join(rng.choices(bits, k=rng.randint(0, 25))) for _ in range(400)]]
    return spark.createDataFrame([(i, t, 1, "f") for i, t in enumerate(texts)] + [(0, "secret=abcdefg", 1, "f")], "doc_id long, text string, gram int, found string").repartition(4), texts


def test_secret_spans_equal_brute_force(secrets):
    df, texts = secrets
    seen = 0
    for r in secret_scan.spans(df).collect():
        options = [texts[r["doc_id"]]] + (["secret=abcdefg"] if r["doc_id"] == 0 else [])
        want = [brute_spans(t) for t in options]
        assert (r["base_sha256"], [r["n_assign"], r["n_access"], r["n_hex"]]) in [(hashlib.sha256(s.encode()).hexdigest(), n) for s, n in want]
        seen += 1
    assert seen == len(texts) + 1
    assert secret_scan.spans(df.filter("doc_id < 0")).isEmpty()


def test_added_rules_and_redaction(spark):
    rows = [(1, "a ghp_" + "A1" * 18 + " b"), (2, "-----BEGIN RSA PRIVATE KEY-----"), (3, "plain"), (4, "password = '0123456789abcdef01234567' end"), (5, None)]
    df = spark.createDataFrame(rows, "doc_id long, text string").withColumn("lang", secret_scan.F.lit("en"))
    got = {r["doc_id"]: r["spans"] for r in secret_scan.spans(df).collect()}
    assert got == {1: "github:2:42", 2: "pem:0:31", 3: "", 4: "assign:0:36,hex:12:36", 5: ""}
    out = {r["doc_id"]: r["text"] for r in secret_scan.redact(df).collect()}
    assert out == {1: "a [GITHUB] b", 2: "[PEM]", 3: "plain", 4: "[ASSIGN]' end", 5: None}
    assert secret_scan.redact(df).columns == df.columns


def test_trigram_queries_admit_every_match():
    rng = random.Random(2)
    for rule in secret_scan.RULES:
        q = secret_scan.trigram_query(rule.pattern)
        samples = {"assign": "xx Api_Key = 'abcdef'", "access": "AKIA" + "A" * 16, "hex": "a" * 24, "github": "gho_" + "a" * 36, "google": "AIza" + "b" * 35, "slack": "xoxb-" + "1" * 10, "stripe": "rk_live_" + "a" * 16, "jwt": "eyJ" + "a" * 8 + ".eyJ" + "b" * 8 + ".c", "pem": "-----BEGIN PRIVATE KEY-----"}
        text = samples[rule.kind].lower() + str(rng.random())
        assert re.search(rule.pattern, samples[rule.kind]) and any(all(g in text for g in b) for b in q)
    assert secret_scan.trigram_query("[0-9a-f]{24,}") == secret_scan.ANY and secret_scan.trigram_query("(abc|x)d+") == secret_scan.ANY
    assert secret_scan.trigram_query("(abc|xyzw)d+e") == frozenset({frozenset({"abc"}), frozenset({"xyz", "yzw"})})


def test_running_sums_of_long_arrays(spark):
    df = spark.createDataFrame([(list(range(n)),) for n in (0, 1, 255, 256, 257, 1000)], "a array<bigint>")
    for r in df.select("a", secret_scan._running(secret_scan.F.col("a")).alias("s")).collect():
        assert r["s"] == (np.cumsum(r["a"]) - r["a"]).tolist()
