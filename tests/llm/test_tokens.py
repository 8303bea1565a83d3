"""Token files, packing, transducer and licence scans against the libraries and brute force."""

import io
import re

import random

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from dqengine.llm import bpe_transducer, licenses, packing, token_files
from dqengine.llm.tokens import WordIds

ODD = ["", "a", " a", "a ", "a  b", "a\n\nb", "a \n b", "é\tb", "don't. It's!\nHe said, \"x\".", "\n", "x1.2, y", "n'est, 3.\n4) z?", "½. a ²", "a\x1fb", "<|endoftext|> x", "日本語。です", "a​b c", "a　b", "a  b"]


@pytest.fixture(scope="module")
def library(vocabularies):
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(vocabularies["byte_bpe_50k.json"])
    return lambda x: np.array(t.encode(x or "", add_special_tokens=False).ids, "<u4").tobytes()


@pytest.fixture(scope="module")
def reference(vocabularies):
    import tiktoken

    ranks = bpe_transducer.read_ranks(vocabularies["byte_bpe_50k.tiktoken"])
    e = tiktoken.Encoding("own", pat_str=vocabularies["pattern"], mergeable_ranks=ranks, special_tokens={})
    return lambda x: np.array(e.encode_ordinary(x or ""), "<u4").tobytes()


def test_cached_words_equal_the_library(vocabularies, library):
    ids = WordIds(vocabularies["byte_bpe_50k.json"])
    assert ids.encode(ODD) == [library(t) for t in ODD]


def test_added_tokens(vocabularies, library):
    text = "hello <|endoftext|> world"
    assert np.frombuffer(library(text), "<u4").tolist() == [31373, 220, 50256, 995]
    assert WordIds(vocabularies["byte_bpe_50k.json"]).encode([text]) == [library(text)]
    plain = WordIds(vocabularies["byte_bpe_50k.json"], plain_text=True)
    assert 50256 not in np.frombuffer(plain.encode([text])[0], "<u4") and plain.encode(["a b."]) == [library("a b.")]


@settings(max_examples=150, deadline=None)
@given(st.text(alphabet=st.sampled_from(list("ab.,'\n \t1é日½_- 　")), max_size=40))
def test_cached_words_on_any_text(vocabularies, library, text):
    assert WordIds.of(vocabularies["byte_bpe_50k.json"]).encode([text]) == [library(text)]


@settings(max_examples=150, deadline=None)
@given(st.text(max_size=40))
def test_transducer_on_any_text(vocabularies, reference, text):
    codec = bpe_transducer.PieceCodec.of(vocabularies["byte_bpe_50k.tiktoken"], vocabularies["pattern"])
    ids = codec.encode(text)
    assert ids == reference(text)
    assert codec.decode(ids) == text.encode()


def test_transducer_forgets_and_still_agrees(vocabularies, reference):
    codec = bpe_transducer.PieceCodec(vocabularies["byte_bpe_50k.tiktoken"], vocabularies["pattern"], most_pieces=5)
    codec.transducer.most = 50
    for t in ["internationalisation of tokenisers", "aaaaaaaaaaaaaaaaaaaaaaaaaaaaaaa", "thnttionshwhing erinedblely", *ODD]:
        assert codec.encode(t) == reference(t)


@given(st.text(max_size=30), st.lists(st.integers(0, 60), max_size=6))
def test_streaming_decode(text, cuts):
    data, stream, out, at = text.encode(), bpe_transducer.Utf8Stream(), "", 0
    for c in sorted(c for c in cuts if c <= len(data)):
        out += stream.push(data[at:c])
        at = c
    assert out + stream.push(data[at:]) + stream.close() == text


@given(st.binary(max_size=40), st.lists(st.integers(0, 40), max_size=6))
def test_streaming_decode_of_any_bytes(data, cuts):
    stream, out, at = bpe_transducer.Utf8Stream(), "", 0
    for c in sorted(c for c in cuts if c <= len(data)):
        out += stream.push(data[at:c])
        at = c
    assert out + stream.push(data[at:]) + stream.close() == data.decode("utf-8", "replace")


def test_one_piece_of_great_length(vocabularies, reference):
    codec = bpe_transducer.PieceCodec(vocabularies["byte_bpe_50k.tiktoken"], vocabularies["pattern"])
    codec.transducer.most = 100
    draw = random.Random(6)
    word = "".join(draw.choice("abcdefghijklmnopqrstuvwxyz") for _ in range(30_000))
    assert codec.encode(word) == reference(word)
    assert len(codec.transducer.threads) <= 101 and not any(len(k) > 64 for k in codec.known)
    assert "".join(codec.stream(codec.encode("日本語" * 500), slice_ids=7)) == "日本語" * 500


def test_transducer_query(odd, odd_rows, none, vocabularies, reference):
    rows = bpe_transducer.encode_decode(odd, vocabularies["byte_bpe_50k.tiktoken"], vocabularies["pattern"]).collect()
    assert sorted((str(r.doc_id), bytes(r.ids), bytes(r.decoded)) for r in rows) == sorted((str(r[0]), reference(r[1]), (r[1] or "").encode()) for r in odd_rows)
    assert bpe_transducer.encode_decode(none, vocabularies["byte_bpe_50k.tiktoken"], vocabularies["pattern"]).count() == 0


def test_frames_give_single_documents(tmp_path):
    path = tmp_path / "x.ids"
    docs = [(k, np.arange(k * 7 % 90, dtype="<u4").tobytes()) for k in range(500)]
    docs.insert(250, (249, np.arange(5000, dtype="<u4").tobytes()))
    with path.open("wb") as out:
        w = token_files.FrameWriter(out, frame_ids=1000)
        for k, ids in docs:
            w.add(k, ids)
        w.close()
    import pyarrow as pa

    source, size = pa.OSFile(str(path)), path.stat().st_size
    reader = token_files.FrameReader(source, size)
    assert list(reader.documents()) == docs
    one = token_files.FrameReader(source, size)
    assert one.find(400) == [docs[401][1]]
    assert one.opened <= 2 < len(one.entries)
    assert [len(x) for x in one.find(249)] == [len(docs[249][1]), 20000]
    assert one.find(10_000) == []


def test_damage_is_found(tmp_path):
    out = io.BytesIO()
    w = token_files.FrameWriter(out)
    w.add(1, np.arange(100, dtype="<u4").tobytes())
    w.close()
    data = bytearray(out.getvalue())

    class Source:
        def read_at(self, n, at):
            return bytes(data[at : at + n])

    reader = token_files.FrameReader(Source(), len(data))
    reader.entries = reader.entries.copy()
    reader.entries["sum"][0] ^= 1
    with pytest.raises(ValueError):
        reader.frame(0)


def test_token_files_in_key_order(odd, odd_rows, none, vocabularies, library):
    rows = sorted(token_files.token_files(odd, vocabularies["byte_bpe_50k.json"], 2).collect(), key=lambda r: r.start)
    key = lambda r: (r[0] is not None, r[0] or 0, r[1] is not None, r[1] or "")
    at = 0
    for got, want in zip(rows, sorted(odd_rows, key=key), strict=True):
        ids = library(want[1]) + np.array([2], "<u4").tobytes()
        assert (got.doc_id, got.start, got.n_tokens, bytes(got.ids)) == (want[0], at, len(ids) // 4, ids)
        at += len(ids) // 4
    assert token_files.token_files(none, vocabularies["byte_bpe_50k.json"], 2).count() == 0


def check_pieces(rows, want, window):
    by_seq, by_doc = {}, {}
    for r in rows:
        by_seq.setdefault(r.sequence_id, []).append(r)
        by_doc.setdefault(r.doc_id, []).append(r)
        assert len(r.ids) == 4 * r.length
    for pieces in by_seq.values():
        at = 0
        for r in sorted(pieces, key=lambda r: r.offset):
            assert r.offset == at
            at += r.length
        assert at <= window
    for doc, pieces in by_doc.items():
        got = sorted((r.start, bytes(r.ids)) for r in pieces)
        assert sum(len(x) for _, x in got) == sum(len(x) for x in want[doc])
        if len(want[doc]) == 1:
            assert b"".join(x for _, x in got) == want[doc][0]
    return len(by_seq)


def test_packing_holds_every_id_once(odd, odd_rows, none, vocabularies, library):
    rows = packing.pack(odd, vocabularies["byte_bpe_50k.json"], 1024, 0).collect()
    want = {}
    for r in odd_rows:
        want.setdefault(r[0], []).append(library(r[1]) + b"\0\0\0\0")
    n = check_pieces(rows, want, 1024)
    total = sum(len(x) // 4 for v in want.values() for x in v)
    assert n <= -(-total // 1024) + odd.rdd.getNumPartitions()
    assert packing.pack(none, vocabularies["byte_bpe_50k.json"]).count() == 0


def test_lane_chooses_the_least_sum_of_squares():
    rng, w = np.random.default_rng(1), 32
    lane, count = packing.Lane(w), [0] * (w + 1)
    for i in range(400):
        s = int(rng.integers(1, 20))
        options = []
        for h in [0, *[h for h in range(1, w) if count[h]]]:
            if h + s <= w:
                after = list(count)
                if h:
                    after[h] -= 1
                if h + s < w:
                    after[h + s] += 1
                options.append((sum(x * x for x in after), -h, after))
        best = min(options)
        lane.put((i, 0, s, np.zeros(s, "<u4")), s)
        assert sum(int(x) ** 2 for x in lane.count) == best[0]
        count = [int(x) for x in lane.count]


BASE = {"gnu general public license": "gpl", "apache license": "apache", "cc by": "cc-by", "mit license": "mit"}


def brute_base(text):
    words = re.findall("[^\x00-\x2f\x3a-\x60\x7b-\x7f]+", re.sub("[A-Z]", lambda m: m[0].lower(), text or ""))
    found = []
    for p, label in BASE.items():
        q = p.split()
        found += [(i, label) for i in range(len(words) - len(q) + 1) if words[i : i + len(q)] == q]
    return len(words), sorted(found)


LICENSED = ["MIT License mit license MIT LICENSE", "cc-by cc by-nc-sa 4.0", "GNU General Public License, version 3.", "the apache\nlicense apache license", "permit license", "CC BY", "É MIT license ÉMIT license"]


@pytest.mark.parametrize("text", LICENSED)
def test_base_places(text):
    got = licenses.Scanner().scan(text)
    n, found = brute_base(text)
    assert (got["n_words"], got["n_base"]) == (n, len(found))
    assert got["first_word"] == min((w for w, _ in found), default=None)
    assert got["last_word"] == max((w for w, _ in found), default=None)
    assert got["base_labels"] == ",".join(sorted({x for _, x in found}))
    assert set(got["base_labels"].split(",")) <= set(got["labels"].split(","))


def test_license_query(odd, odd_rows, none):
    rows = licenses.scan_licenses(odd).collect()
    assert sorted((str(r.doc_id), r.n_words, r.n_base) for r in rows) == sorted((str(r[0]), brute_base(r[1])[0], len(brute_base(r[1])[1])) for r in odd_rows)
    tagged = next(r for r in rows if r.doc_id == 13)
    assert {"mit", "apache-2.0", "gpl-2.0-only-with-classpath-exception-2.0"} <= set(tagged.labels.split(",")) and tagged.score == 1.0 and tagged.permissive is False
    assert licenses.scan_licenses(none).count() == 0


def test_expressions():
    assert licenses.postfix("MIT OR Apache-2.0 AND GPL-2.0 WITH X-exception") == ["mit", "apache-2.0", "gpl-2.0", "x-exception", "with", "and", "or"]
    assert licenses.evaluate("MIT OR GPL-3.0") == ({"mit", "gpl-3.0"}, True)
    assert licenses.evaluate("(MIT OR GPL-3.0) AND GPL-2.0")[1] is False
    assert licenses.evaluate("MIT AND (") is None and licenses.evaluate("AND MIT") is None and licenses.evaluate("") is None
    assert licenses.evaluate("MIT */ int x;") == ({"mit"}, True)
    assert licenses.evaluate("see LICENSE file") is None and licenses.evaluate("MIT OR whatever") is None
    assert licenses.evaluate("LicenseRef-own OR BSD-3-Clause")[0] == {"licenseref-own", "bsd-3-clause"}
    assert all(map(licenses.is_licence, ["GPL-2.0-only", "LGPL-2.1-or-later", "CC-BY-SA-4.0", "BSD-2-Clause-Patent", "MIT-0", "0BSD", "Python-2.0.1", "GPL-3.0+"]))
    assert licenses.evaluate("GPL-2.0-only WITH Classpath-exception-2.0")[0] == {"gpl-2.0-only-with-classpath-exception-2.0"}
    assert licenses.Scanner().scan("SPDX-License-Identifier: see LICENSE file")["labels"] == ""
