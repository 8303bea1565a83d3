"""A text of several megabytes through every operator, and the pipeline against a brute-force version."""

import random
import re
from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from dqengine.llm import bpe_transducer, host_rules, language_id, licenses, order_minhash, packing, secret_scan, sharding, token_files
from tests.llm.conftest import prose
from tests.llm.test_search import classes_of

SECRET = "9233a8ecf7c5b09fe5949719b6b82bc439e9329b"


@pytest.fixture(scope="module")
def long_text():
    draw = random.Random(1)
    words = prose(draw, 500_000).split()
    return " ".join(words[:250_000]) + f' token = "{SECRET}" under the MIT License ' + " ".join(words[250_000:])


@pytest.fixture(scope="module")
def long_docs(spark, long_text):
    near = long_text.replace(" the ", " THE ", 40)
    rows = [(1, long_text, "en", "a"), (2, near, "en", "a"), (3, "short one", "en", "a")]
    return spark.createDataFrame([(i, t, g, s, len(t)) for i, t, g, s in rows], "doc_id long, text string, lang string, source string, n_chars long").repartition(3)


def test_rules_and_shards(long_docs, long_text):
    rows = {r.doc_id: r for r in host_rules.judge(long_docs).collect()}
    assert len(long_text) > 2_500_000 and rows[1].n_words == len(long_text.split())
    windows = Counter(zip(w := long_text.split(), w[1:], w[2:]))
    covered = {i + k for i, x in enumerate(zip(w, w[1:], w[2:])) if windows[x] > 1 for k in range(3)}
    assert rows[1].n_repeat_words == len(covered)
    assert sharding.shard_rows(long_docs, sharding.spread(4)).count() == 3


def test_language_secrets_and_licences(spark, long_docs, long_text):
    model = language_id.train(spark.read.parquet("/root/testdata/sf0.001/documents.parquet"))
    assert {r.doc_id: r.lang_pred for r in language_id.predict(long_docs, model).collect()}[1] == "en"
    cleaned = {r.doc_id: r for r in secret_scan.redact(long_docs).collect()}
    assert cleaned[1].text == long_text.replace(SECRET, secret_scan.MASK) and cleaned[1].n_chars == len(cleaned[1].text)
    assert {r.doc_id: r.base_labels for r in licenses.scan_licenses(long_docs).collect()}[1] == "mit"


def test_near_copies(long_docs):
    got = {r.doc_id: r.class_id for r in order_minhash.near_duplicates(long_docs).collect()}
    assert got == {1: 1, 2: 1, 3: 3}


def test_tokens(spark, long_docs, long_text, vocabularies, tmp_path):
    from tokenizers import Tokenizer

    ids = Tokenizer.from_file(vocabularies["byte_bpe_50k.json"]).encode(long_text, add_special_tokens=False).ids
    read = {r.doc_id: bytes(r.ids) for r in token_files.token_files(long_docs, vocabularies["byte_bpe_50k.json"], 2).collect()}
    assert read[1] == np.array([*ids, 2], "<u4").tobytes()
    pieces = sorted((r.start, bytes(r.ids)) for r in packing.pack(long_docs, vocabularies["byte_bpe_50k.json"]).collect() if r.doc_id == 1)
    assert b"".join(x for _, x in pieces) == np.array([*ids, 0], "<u4").tobytes()
    coded = {r.doc_id: r for r in bpe_transducer.encode_decode(long_docs, vocabularies["byte_bpe_50k.tiktoken"], vocabularies["pattern"]).collect()}
    assert bytes(coded[1].decoded) == long_text.encode() and bytes(coded[1].ids) == np.array(ids, "<u4").tobytes()


def counts(text):
    words = re.findall("[^\x20\x09-\x0d]+", text or "")
    windows = Counter(zip(words, words[1:], words[2:]))
    covered = {i + k for i, x in enumerate(zip(words, words[1:], words[2:])) if windows[x] > 1 for k in range(3)}
    lines = [x for x in (text or "").split("\n") if re.search("[^\x20\x09-\x0d]", x)]
    symbols = len(re.findall("[#*$%&|<>]", text or ""))
    base = len(words) < 50 or 100 * len(covered) > 50 * len(words)
    return base, base or 10 * symbols > len(words) or 10 * (len(lines) - len(set(lines))) > 3 * len(lines)


def test_pipeline_equals_brute_force(spark, sf, vocabularies):
    """Quality by plain counts and the fitted prior, near copies over all pairs, secrets by their pattern, ids by the
    library; the language stage is checked on its own, here it is asked for its verdicts."""
    from tokenizers import Tokenizer

    docs = spark.read.parquet(f"{sf}/documents.parquet")
    rows = {r.doc_id: r for r in docs.collect()}
    failed = {i: counts(r.text) for i, r in rows.items()}
    hosts = {s: [i for i, r in rows.items() if r.source == s] for s in {r.source for r in rows.values()}}
    n = {s: len(x) for s, x in hosts.items()}
    k = {s: sum(failed[i][1] for i in x) for s, x in hosts.items()}
    p = sum(k.values()) / sum(n.values())
    even, room = p * (1 - p), sum(n.values()) - sum(x * x for x in n.values()) / sum(n.values()) - (len(n) - 1)
    rho = (sum(k[s] ** 2 / n[s] for s in n) - sum(n.values()) * p * p - (len(n) - 1) * even) / (even * room)
    strength = 1e6 if rho <= 1e-6 else max(1e-3, min(1e6, (1 - rho) / rho))
    rate = {s: (k[s] + p * strength) / (n[s] + strength) for s in n}
    clean = p - host_rules.CLEANER * (p * (1 - p) / (strength + 1)) ** 0.5
    kept = {i for i, r in rows.items() if not failed[i][0] and rate[r.source] <= 0.75 and not (failed[i][1] and rate[r.source] >= clean)}
    left = docs.filter(F.col("doc_id").isin(sorted(kept)))
    verdicts = language_id.predict(left, language_id.train(left)).collect()
    kept = {r.doc_id for r in verdicts if r.accepted}
    classes = classes_of([(i, rows[i].text) for i in sorted(kept)])
    # the least id of a class stays; of its texts the one of least digest, but here ids name one text each
    stay = {i: rows[i].text for (i, _), c in classes.items() if c == i}
    library = Tokenizer.from_file(vocabularies["byte_bpe_50k.json"])
    want = {}
    for i, t in stay.items():
        masked = re.sub('(?i)(?<=token = ")[0-9a-f]{40}', secret_scan.MASK, t)
        want[i] = np.array([*library.encode(masked, add_special_tokens=False).ids, 0], "<u4").tobytes()
    got: dict[int, list] = {}
    windows: dict[int, list] = {}
    for r in corpus_pipeline.run(spark, sf).collect():
        got.setdefault(r.doc_id, []).append((r.start, bytes(r.ids)))
        windows.setdefault(r.sequence_id, []).append((r.offset, r.length))
    assert {i: b"".join(x for _, x in sorted(pieces)) for i, pieces in got.items()} == want
    for pieces in windows.values():
        at = 0
        for offset, length in sorted(pieces):
            assert offset == at
            at += length
        assert at <= 1024
