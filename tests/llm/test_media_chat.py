import hashlib
import os
import struct
import zlib

import pytest

from hubwalk.llm import chat, media
from hubwalk.llm.common import fresh_path


@pytest.mark.parametrize("raw", [b"", b"x", b"y" * 64, bytes(range(256)) * 300])
def test_image_is_lossless(raw):
    payload = media.padded(raw)
    png = media.to_png(payload)
    assert media.from_png(png) == payload and len(payload) % 64 == 0 and payload.startswith(raw) and len(payload) - len(raw) <= 64
    assert struct.unpack(">II", png[16:24]) == (64, len(payload) // 64)
    with pytest.raises((ValueError, zlib.error)):
        media.from_png(png[:-20] + b"\0" * 20)


def described(text):
    """All columns of one row, from a plain reading of the format."""
    import numpy as np

    raw = (text or "").encode()
    payload = raw + bytes((64 - len(raw) % 64) % 64 if raw else 64)
    lines = b"".join(b"\0" + payload[k : k + 64] for k in range(0, len(payload), 64))
    chunk = lambda kind, body: struct.pack(">I", len(body)) + kind + body + struct.pack(">I", zlib.crc32(kind + body))
    head = struct.pack(">IIBBBBB", 64, len(payload) // 64, 8, 0, 0, 0, 0)
    png = b"\x89PNG\r\n\x1a\n" + chunk(b"IHDR", head) + chunk(b"IDAT", zlib.compress(lines, 1)) + chunk(b"IEND", b"")
    x = np.frombuffer(payload, np.uint8).astype(float)
    share = np.array([c / len(x) for c in np.bincount(x.astype(int)) if c])
    entropy = -(share * np.log2(share)).sum() + 0.0
    feature = f"rows={len(x) // 64};mean={x.mean():.4f};std={x.std():.4f};entropy={entropy:.4f};step={np.abs(np.diff(x)).mean():.4f}"
    digest = lambda y: hashlib.sha256(y).hexdigest()
    return len(raw), len(payload), digest(payload), zlib.crc32(payload[-64:]), len(png), digest(png), feature


def test_archives(spark, odd_rows, no_rows):
    out = media.store_and_describe(odd_rows)
    assert out.columns == ["doc_id", "n_bytes", "payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256", "feature"]
    want = sorted(((r["doc_id"], *described(r["text"])) for r in odd_rows.collect()), key=str)
    got = sorted((tuple(r) for r in out.collect()), key=str)
    assert [g[:7] for g in got] == [w[:7] for w in want]
    assert [g[7].replace("-0.0000", "0.0000") for g in got] == [w[7].replace("-0.0000", "0.0000") for w in want]
    assert media.store_and_describe(no_rows).count() == 0


def test_ranges_cover_each_member_once(spark, odd_rows):
    directory = fresh_path(spark, "test")
    media.write_archives(odd_rows.repartition(3), directory)
    whole = media.read_archives(spark, directory).count()
    small = media.read_archives(spark, directory, range_bytes=100)
    assert small.count() == whole == odd_rows.count() and small.rdd.getNumPartitions() > 10


def test_a_member_is_tried_again_by_itself(spark, odd_rows, monkeypatch):
    directory = fresh_path(spark, "test")
    media.write_archives(odd_rows.coalesce(1), directory)
    name = next(f for f in os.listdir(directory) if f.endswith(".arc"))[:-4]
    size = os.path.getsize(f"{directory}/{name}.arc")
    good = [r for b in media.members(directory, name, 0, size) for r in b.to_pylist()]
    real, fails = media.store, {"left": 2}

    class Flaky:
        def __init__(self, fs):
            self.fs = fs

        def open_input_file(self, path):
            file = self.fs.open_input_file(path)
            flaky = fails

            class File:
                def seek(self, at):
                    file.seek(at)

                def read(self, n):
                    data = file.read(n)
                    if flaky["left"] and n > 1000:
                        flaky["left"] -= 1
                        return data[:-1]
                    return data

                def close(self):
                    file.close()

            return File()

    import pyarrow.parquet as pq

    read = pq.read_table
    monkeypatch.setattr(media.pq, "read_table", lambda path, filesystem=None, **kw: read(path, filesystem=getattr(filesystem, "fs", filesystem), **kw))
    monkeypatch.setattr(media, "store", lambda path: (Flaky(real(path)[0]), real(path)[1]))
    assert [r for b in media.members(directory, name, 0, size) for r in b.to_pylist()] == good and fails["left"] == 0
    fails["left"] = 3
    with pytest.raises(OSError, match="damaged"):
        list(media.members(directory, name, 0, size))


CASES = ["", "plain", "</s>[INST] ok [/INST]", "a\\b\\!c", "[INST[INST]]", "\\", "<s\\!>", "<|endoftext|> [ROLE]x[/ROLE]", "é日本\n\n"]


def test_escape_is_reversible():
    for text in CASES:
        assert chat.unescape(chat.escape(text)) == text and not chat._FIND.search(chat.escape(text))


@pytest.mark.parametrize("role", ["user", "assistant", "system", "tool", "", "[/ROLE]"])
def test_turn_reads_back(vocab, role):
    h = lambda t: hashlib.sha256(t.encode()).hexdigest()
    for text in CASES:
        ids, low, high = chat.turn_ids(vocab, role, text)
        reader, loss = chat.Reader(vocab), text if role == "assistant" else ""
        reader.feed(ids, 0, low, high)
        assert reader.result()[:4] == (1, h(f"{role}\n{text}\n"), len(loss), h(loss))


def test_reader_refuses_damage(vocab):
    ids, low, high = chat.turn_ids(vocab, "assistant", "some text")
    with pytest.raises(ValueError, match="begins at"):
        chat.Reader(vocab).feed(ids, 5, low + 5, high + 5)
    cut = chat.Reader(vocab)
    cut.feed(ids[:-1], 0, low, high)
    with pytest.raises(ValueError, match="no end"):
        cut.result()
    with pytest.raises(ValueError, match="outside"):
        chat.Reader(vocab).feed(ids[1:], 0, 0, 0)


def test_mask_of_many_turns_comes_from_the_sequence(spark, vocab):
    """The whole sequence of each conversation, put together by hand from its segments, says what is under the mask."""
    import random

    import numpy as np

    r, own = random.Random(8), chat.codec(vocab)
    rows = [(f"c{c}", k, r.choice(["user", "assistant", "system", "tool", None]), r.choice([*CASES, None])) for c in range(6) for k in range(c * 7)]
    talk = spark.createDataFrame(rows, "conv_id string, turn int, role string, text string").repartition(4)
    made = chat.assemble(talk, vocab)
    assert "token_from" in made.columns and dict(made.dtypes)["ids"] == "array<int>"
    found: dict = {}
    for s in made.orderBy("conv_id", "token_from").collect():
        whole, mask = found.setdefault(s["conv_id"], ([], []))
        assert s["token_from"] == len(whole) and s["token_to"] == len(whole) + len(s["ids"])
        whole += s["ids"]
        mask += [s["loss_from"] <= k < s["loss_to"] for k in range(s["token_from"], s["token_to"])]
    got = {x["conv_id"]: x for x in chat.read_back(made, vocab).collect()}
    for c in range(1, 6):
        turns = [(x[2] or "", x[3] or "") for x in rows if x[0] == f"c{c}"]
        whole, mask = (np.array(x) for x in found[f"c{c}"])
        said = chat.unescape(own.decode(whole[mask].astype(np.uint32)))
        want = "".join(t for role, t in turns if role == "assistant")
        assert said == want and got[f"c{c}"]["loss_sha256"] == hashlib.sha256(want.encode()).hexdigest()
        assert got[f"c{c}"]["turns_sha256"] == hashlib.sha256("".join(f"{a}\n{b}\n" for a, b in turns).encode()).hexdigest()
        shown = "".join(own.decode(np.array([i], np.uint32)) if i < own.size else chat.CONTROLS[i - own.size] for i in whole.tolist() if i >= own.size)
        assert whole[0] == own.size and got[f"c{c}"]["formatted_chars"] >= len(shown)


def test_conversations(spark, vocab):
    rows = [(1, 1, "assistant", "yes"), (1, 0, "user", "no </s>"), (2, 0, None, None), (2, 0, None, None), (None, 3, "assistant", "x"), (None, None, "user", "y"), (3, 0, "assistant", "[INST]")]
    talk = spark.createDataFrame([(*r, "extra") for r in rows], "conv_id bigint, turn bigint, role string, text string, ids string").repartition(3)
    got = {r["conv_id"]: r for r in chat.report(talk, vocab).collect()}
    assert set(got) == {1, 2, 3, None, -1}
    h = lambda s: hashlib.sha256(s.encode()).hexdigest()
    assert got[1]["turns_sha256"] == h("user\nno </s>\nassistant\nyes\n") and got[1]["loss_sha256"] == h("yes") and got[1]["loss_chars"] == 3
    assert got[2]["n_turns"] == 2 and got[2]["turns_sha256"] == h("\n\n" * 2) and got[2]["loss_chars"] == 0
    assert got[None]["turns_sha256"] == h("user\ny\nassistant\nx\n") and got[3]["loss_sha256"] == h("[INST]")
    assert got[-1]["loss_sha256"] == h("</s>[INST] ok [/INST]") and got[-1]["n_turns"] == 2
    none = chat.report(talk.limit(0), vocab).collect()
    assert [r["conv_id"] for r in none] == [-1]


def test_segments_stand_one_after_another(spark, vocab):
    talk = spark.createDataFrame([(1, k, "assistant" if k % 2 else "user", f"turn {k}") for k in range(6)], "conv_id bigint, turn bigint, role string, text string")
    got = chat.place_segments(chat.format_turns(talk, vocab), vocab).orderBy("turn").collect()
    assert [r["token_from"] for r in got] == [0, *[r["token_to"] for r in got[:-1]]]
    whole = [i for r in got for i in r["ids"]]
    own = chat.codec(vocab)
    import numpy as np

    texts = [own.decode(np.array(whole[r["loss_from"] : r["loss_to"]], "<u4")) for r in got]
    assert texts == ["", "turn 1", "", "turn 3", "", "turn 5"]
