"""Each operator against brute force, an exact round trip, or held-out accuracy, and on odd input."""

import hashlib
import random
import re
import zlib
from collections import defaultdict

import numpy as np
import pytest
from pyspark.sql import functions as F

from spotlight.llm import arc_to_warc, common, cost_packing, elias_fano_tokens, fragment_join, language_fusion, license_align, projection_neardup, skip_chain_pii, source_mix, telephony_audio
from spotlight.llm.tokenising import Encoder, vocabulary

DOCS = "doc_id long, text string, lang string, source string"


def empty(spark):
    return spark.createDataFrame([], DOCS)


# components
def test_components(spark):
    rng = random.Random(3)
    edges = [(rng.randrange(200), rng.randrange(200)) for _ in range(150)]
    got = {r["node"]: r["component"] for r in common.components(spark.createDataFrame(edges, "a long, b long")).collect()}
    root = {x: x for e in edges for x in e}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for a, b in edges:
        a, b = find(a), find(b)
        root[max(a, b)] = min(a, b)
    linked = {x for a, b in edges if a != b for x in (a, b)}
    assert got == {x: find(x) for x in linked}


def test_components_of_hubs_and_chains(spark, monkeypatch):
    """Nodes with many neighbours are joined by broadcast; long chains settle; what doesn't settle is an error."""
    monkeypatch.setattr(common, "HUB_EDGES", 5)
    edges = [(1000, k) for k in range(1, 300)] + [(k, k + 1) for k in range(2000, 2200)] + [(5, 3000), (3000, 2100)]
    rows = spark.createDataFrame(edges, "a long, b long").repartition(7)
    got = {r["node"]: r["component"] for r in common.components(rows).collect()}
    assert got == {x: 1 for e in edges for x in e}
    flat = {tuple(r) for r in common.with_least(rows.select(F.col("a").alias("u"), F.col("b").alias("v")), 5).collect()}
    least = {a: min(y for x, y in edges if x == a) for a, _ in edges}
    assert flat == {(a, b, least[a]) for a, b in edges}
    assert common.components(rows.limit(0)).count() == 0
    with pytest.raises(RuntimeError):
        common.components(rows, most_rounds=1)

# tokenising
ODD = ["", " a  b ", "x\n\ny", "a<|endoftext|> b it's'll 12 3½ ²", "ＡÅ é́ x", "\x1ca b", "don't stop\tme", "ΑΣ σας İI", "foo.bar, baz!?", "  ", "\n", "日本語 テスト", "a​b 😀 😀😀", "_x_ y_", "ﬁ ǅ", "one.\ntwo, three.\n\nfour", "a .. b", " , ", "<|startoftext|>x <|endoftext|>.", "x \n y", "\nq w\n e", "a\x1fb c", "\u0130\u0130. x", "\u0958. \u0958, x", "end.\n", "\n\nq"]


@pytest.mark.parametrize("name", ["byte_bpe_50k.json", "word_bpe_49k.json"])
def test_encoder_equals_library(name, words):
    rng = random.Random(1)
    spaces = [chr(c) for c in range(0x3100) if chr(c).isspace() or c in (0x180E, 0x200B, 0x2060)]
    texts = ODD + [f"ab{c}cd. {c} ef{c}" for c in spaces] + [" ".join(rng.choice(words) + rng.choice(["", "", ".", ",", ".\nUp", "'s", " 42", " –"]) for _ in range(200)) for _ in range(20)]
    enc = Encoder(vocabulary(name))
    want = [np.array(e.ids, "<u4").tobytes() for e in enc.tool.encode_batch(texts, add_special_tokens=False)]
    assert enc.ids(texts) == want
    assert enc.ids([None, *texts]) == [b"", *want]


# op 1
def brute_links(x, threshold=0.9):
    u = x / np.linalg.norm(x, axis=1, keepdims=True)
    hit = u @ u.T >= threshold
    np.fill_diagonal(hit, False)
    return hit


def test_projection_neardup(spark):
    rng = np.random.default_rng(5)
    x = rng.standard_normal((300, 32))
    x[100:140] = x[0] + 0.15 * rng.standard_normal((40, 32))
    x[200:220] = x[7]
    x = x.astype("float32")
    rows = [(i, v.tolist(), "a", "b") for i, v in enumerate(x)]
    rows += [(1000, None, "", ""), (1001, [0.0] * 32, "", ""), (1002, [float("nan")] * 32, "", ""), (1003, [1.0, None] + [0.0] * 30, "", ""), (None, x[7].tolist(), "", ""), (1004, [], "", "")]
    got = projection_neardup.near_duplicates(spark.createDataFrame(rows, "vec_id long, embedding array<float>, node string, raw string")).collect()
    assert len(got) == len(rows)
    hit = brute_links(x.astype(float))
    by = {r["vec_id"]: r for r in got}
    assert all(by[i]["n_links"] == hit[i].sum() for i in range(300))
    root = common.local_roots(300, *np.nonzero(hit))
    assert all(by[i]["component_id"] == root[i] and by[i]["kept"] == (root[i] == i) for i in range(300))
    assert all(by[i]["n_links"] == 0 and by[i]["kept"] for i in range(1000, 1005))
    none = spark.createDataFrame([], "vec_id long, embedding array<float>")
    assert projection_neardup.near_duplicates(none).count() == 0


def test_projection_neardup_in_dense_cone(spark):
    """Pairs just above the threshold inside a crowd of vectors that are alike, but below it."""
    rng = np.random.default_rng(12)

    def at(cosine, x, other):  # unit vectors at that cosine to x
        other = other - (other * x).sum(1, keepdims=True) * x
        return cosine * x + np.sqrt(1 - cosine**2) * other / np.linalg.norm(other, axis=1, keepdims=True)

    axis = np.zeros((1, 256))
    axis[0, 0] = 1.0
    x = at(np.sqrt(0.84), axis, rng.standard_normal((4000, 256)))
    x[3700:] = at(0.905, x[:300], axis - x[:300] + 0.6 * rng.standard_normal((300, 256)) / 16)
    hit = brute_links(x)
    want = common.local_roots(len(x), *np.nonzero(hit))
    rows = [(i, v.tolist()) for i, v in enumerate(x)]
    got = {r["vec_id"]: r for r in projection_neardup.near_duplicates(spark.createDataFrame(rows, "vec_id long, embedding array<double>")).collect()}
    linked = np.flatnonzero(hit.any(1))
    assert len(linked) >= 600 and hit.sum() < 8000
    assert np.mean([got[i]["component_id"] == want[i] for i in linked]) >= 0.99
    assert sum(got[i]["n_links"] for i in linked) >= 0.99 * hit.sum()


def test_projection_neardup_recall(spark):
    """10,000 vectors, 1,000 pairs planted just above the threshold: at least 0.99 of what brute force links, nothing else."""
    rng = np.random.default_rng(16)
    x = rng.standard_normal((9000, 32))
    base = x[:1000] / np.linalg.norm(x[:1000], axis=1, keepdims=True)
    side = rng.standard_normal((1000, 32))
    side -= (side * base).sum(1, keepdims=True) * base
    side /= np.linalg.norm(side, axis=1, keepdims=True)
    c = rng.uniform(0.901, 0.93, (1000, 1))
    x = np.vstack([x, c * base + np.sqrt(1 - c * c) * side])
    hit = brute_links(x)
    got = {r["vec_id"]: r["n_links"] for r in projection_neardup.near_duplicates(spark.createDataFrame([(k, v.tolist()) for k, v in enumerate(x)], "vec_id long, embedding array<double>")).collect()}
    links = np.array([got[k] for k in range(len(x))])
    assert (links <= hit.sum(1)).all() and links.sum() >= 0.99 * hit.sum()


def test_projection_neardup_odd_sizes(spark):
    """Very large and very small components link as their directions do; null and infinite ones don't."""
    rows = [(1, [1e200, 2e200]), (2, [1e-200, 2e-200]), (3, [1.0, 2.0]), (4, [1.0, None]), (5, [float("inf"), 1.0]), (6, [0.0, -0.0]), (7, None), (8, []), (9, [2.0, -1.0])]
    got = {r["vec_id"]: (r["n_links"], r["component_id"]) for r in projection_neardup.near_duplicates(spark.createDataFrame(rows, "vec_id long, embedding array<double>")).collect()}
    assert got == {1: (2, 1), 2: (2, 1), 3: (2, 1), **{k: (0, k) for k in (4, 5, 6, 7, 8, 9)}}


# op 2
def test_telephony_tables_and_adpcm():
    mu, al = telephony_audio.mulaw_table(), telephony_audio.alaw_table()
    assert mu[0xFF] == 0 and mu[0x00] == -32124 and mu[0x80] == 32124 and len(set(mu.tolist())) == 255
    assert al[0xD5] == 8 and al[0x55] == -8 and al[0xAA] == 32256 and len(set(al.tolist())) == 256
    rng = np.random.default_rng(2)
    blocks = rng.integers(0, 256, (5, 64), dtype=np.uint8)
    got = telephony_audio.adpcm_blocks(blocks)
    for row, out in zip(blocks, got):  # one sample at a time, with plain integers
        value, index = int(row[:2].copy().view("<i2")[0]), min(int(row[2]), 88)
        want = [value]
        for byte in row[4:].tolist():
            for code in (byte & 15, byte >> 4):
                step = int(telephony_audio.STEPS[index])
                d = step >> 3
                d += step * ((code >> 2) & 1) + (step >> 1) * ((code >> 1) & 1) + (step >> 2) * (code & 1)
                value = max(-32768, min(32767, value - d if code & 8 else value + d))
                index = max(0, min(88, index + [-1, -1, -1, -1, 2, 4, 6, 8][code & 7]))
                want.append(value)
        assert out.tolist() == want


def plain_wav(payload, codec):
    """A stored file, field by field."""
    tag, bits, block, extra = {"mulaw": (7, 8, 1, b"\0\0"), "alaw": (6, 8, 1, b"\0\0"), "ima_adpcm": (17, 4, 192, b"\2\0\x79\1")}[codec]
    rate = 8000 * 192 // 377 if codec == "ima_adpcm" else 8000
    head = b"".join([tag.to_bytes(2, "little"), b"\1\0", (8000).to_bytes(4, "little"), rate.to_bytes(4, "little"), block.to_bytes(2, "little"), bits.to_bytes(2, "little"), extra])
    body = b"WAVEfmt " + len(head).to_bytes(4, "little") + head + b"data" + len(payload).to_bytes(4, "little") + payload
    return b"RIFF" + len(body).to_bytes(4, "little") + body


def plain_feature(payload, codec):
    """Feature and PCM checksum of a payload, sample by sample with plain integers."""
    pcm = []
    if codec == "ima_adpcm":
        for k in range(0, len(payload), 192):
            b = payload[k : k + 192]
            value, index = int.from_bytes(b[:2], "little", signed=True), min(b[2], 88)
            pcm.append(value)
            for code in [c for x in b[4:] for c in (x & 15, x >> 4)]:
                step = int(telephony_audio.STEPS[index])
                d = (step >> 3) + (step if code & 4 else 0) + (step >> 1 if code & 2 else 0) + (step >> 2 if code & 1 else 0)
                value = max(-32768, min(32767, value - d if code & 8 else value + d))
                index = max(0, min(88, index + [-1, -1, -1, -1, 2, 4, 6, 8][code & 7]))
                pcm.append(value)
    else:
        for x in payload:
            c = x ^ (0xFF if codec == "mulaw" else 0x55)
            part, low = (c >> 4) & 7, c & 15
            if codec == "mulaw":
                v = (((low << 3) + 132) << part) - 132
                pcm.append(-v if c & 0x80 else v)
            else:
                v = (low << 4) + 8 if part == 0 else ((low << 4) + 0x108) << (part - 1)
                pcm.append(v if c & 0x80 else -v)
    twice = [y for a, b in zip(pcm, pcm[1:] + pcm[-1:]) for y in (a, (a + b) >> 1)]
    held = b"".join(x.to_bytes(2, "little", signed=True) for x in twice)
    signs = sum((a < 0) != (b < 0) for a, b in zip(pcm, pcm[1:]))
    return f"{len(pcm)}:{sum(x * x for x in pcm)}:{max(map(abs, pcm))}:{signs}:{zlib.crc32(held)}", held


@pytest.mark.parametrize("codec", ["mulaw", "alaw", "ima_adpcm", None])
def test_telephony_against_plain_decoding(spark, odd_docs, codec):
    """The query's every column by brute force."""
    got = telephony_audio.digest(telephony_audio.through_files(odd_docs, codec=codec, keep_pcm=False)).collect()
    assert len(got) == 7
    for r in got:
        raw = {1: "alpha beta gamma delta epsilon", 4: "alpha beta gamma delta epsilon", 5: "long word " * 3000, None: "x y"}.get(r["doc_id"], "").encode()
        payload = raw + b" " * (-len(raw) % 192 if raw else 192)
        own = codec or ["mulaw", "alaw", "ima_adpcm"][zlib.crc32(payload) % 3]
        media, (feature, held) = plain_wav(payload, own), plain_feature(payload, own)
        assert (r["n_bytes"], r["payload_bytes"], r["payload_sha256"]) == (len(raw), len(payload), hashlib.sha256(payload).hexdigest())
        assert r["tail_crc32"] == zlib.crc32(payload[-16:]) and r["codec"] == own
        assert (r["media_bytes"], r["media_sha256"]) == (len(media), hashlib.sha256(media).hexdigest())
        assert (r["feature"], r["pcm_bytes"], r["pcm_sha256"]) == (feature, len(held), hashlib.sha256(held).hexdigest())
    assert telephony_audio.through_files(empty(spark), codec=codec).count() == 0


def test_stored_pcm(spark, odd_docs, tmp_path):
    held = {(r["doc_id"], hashlib.sha256(r["pcm"]).hexdigest()) for r in telephony_audio.stored_pcm(odd_docs, str(tmp_path / "pcm")).collect()}
    assert held == {(r["doc_id"], r["pcm_sha256"]) for r in telephony_audio.through_files(odd_docs, keep_pcm=False).collect()}


def test_adpcm_across_files():
    rng = np.random.default_rng(3)
    files = [telephony_audio.to_wav(rng.integers(0, 256, 192 * n, dtype=np.uint8).tobytes(), c) for n, c in ((1, "ima_adpcm"), (3, "alaw"), (2, "ima_adpcm"), (1, "mulaw"))]
    assert all((a == telephony_audio.decode(f)).all() for a, f in zip(telephony_audio.decode_all(files), files))



# op 3
def test_assign_is_exact_and_balanced():
    rng = random.Random(4)
    lengths = [rng.choice([1, 5, 300, 900, 2048, 5000]) for _ in range(300)] + [0]
    pieces, n = cost_packing.assign(lengths)
    assert n == -(-sum(lengths) // 2048)
    cover, seqs = defaultdict(list), defaultdict(list)
    for d, start, length, s, offset in pieces:
        cover[d].append((start, length))
        seqs[s].append((offset, length))
    for d, own in cover.items():
        at = 0
        for start, length in sorted(own):
            assert start == at and length > 0
            at += length
        assert at == lengths[d]
    for own in seqs.values():
        at = 0
        for offset, length in sorted(own):
            assert offset == at
            at += length
        assert at <= 2048
    assert sorted(seqs) == list(range(n))


def test_assign_takes_the_lowest_cost_with_room():
    """Each whole remainder goes where a plain search over all sequences puts it; a cut one fills the roomiest."""
    rng = random.Random(4)
    for _ in range(30):
        lengths = [rng.choice([1, 3, 9, 17, 40, 64, 65, 200]) for _ in range(rng.randint(1, 40))]
        pieces, n = cost_packing.assign(lengths, size=64)
        full = sum(x // 64 for x in lengths)
        cost, room = [0.0] * (n - full), [64] * (n - full)
        rest = [p for p in pieces if p[3] >= full]
        left = {d: x % 64 for d, x in enumerate(lengths)}
        assert [left[d] for d, *_ in dict((p[0], p) for p in rest).values()] == sorted((x % 64 for x in lengths if x % 64), reverse=True)
        for d, start, length, s, offset in rest:
            s -= full
            fits = [k for k in range(len(room)) if room[k] >= left[d]]
            if fits:
                assert length == left[d] and s == min(fits, key=lambda k: (cost[k], k))
            else:
                assert s == min(range(len(room)), key=lambda k: (-room[k], k)) and length == room[s]
            assert offset == 64 - room[s]
            cost[s] += cost_packing.LINEAR * length + cost_packing.QUADRATIC * length * length
            room[s] -= length
            left[d] -= length


def test_pack(spark, odd_docs):
    path = vocabulary("byte_bpe_50k.json")
    got = cost_packing.pack(odd_docs, path).collect()
    enc = Encoder(path)
    texts = defaultdict(list)
    for r in odd_docs.collect():
        texts[r["doc_id"]].append(enc.whole(r["text"] or "") + b"\x01\0\0\0")
    rows = defaultdict(list)
    for r in got:
        rows[r["doc_id"], r["row"]].append(r)
    assert len(rows) == 7
    for (doc, _), own in rows.items():
        ids = b"".join(bytes(r["ids"]) for r in sorted(own, key=lambda r: r["start"]))
        assert ids in texts[doc] and all(r["doc_tokens"] == len(ids) // 4 for r in own)
    assert cost_packing.pack(empty(spark), path).count() == 0


# op 4
def slow_spans(text):
    out = [("email", *m.span()) for m in re.finditer(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", text)]
    out += [("ip", *m.span()) for m in re.finditer(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", text) if all(int(p) <= 255 for p in m[0].split("."))]
    for m in re.finditer(r"[0-9]([\x20-]?[0-9])+", text):
        d = re.sub("[^0-9]", "", m[0])
        if 13 <= len(d) <= 19 and skip_chain_pii.luhn(d):
            out.append(("card", *m.span()))
    return out + [("phone", *m.span()) for m in re.finditer(r"\+[0-9][\x20().0-9-]+[0-9]", text) if 9 <= len(re.sub("[^0-9]", "", m[0])) <= 15]


def test_base_spans_equal_patterns():
    rng = random.Random(9)
    for _ in range(3000):
        text = "".join(rng.choice(["a", "b.c", "@", "@x.y", "_", "%", "-", " ", "1", "23", "4111111111111111", ".", "+1 (222) 555-0101", "10.0.0.255", "300.1.1.1", "é", "+"]) for _ in range(rng.randint(0, 14)))
        assert skip_chain_pii.base_spans(text) == slow_spans(text), text


def test_skip_chain_adds_consistent_labels(spark):
    names = [f"user{k}.{k % 97:02d}@mail{k % 9}.example.com" for k in range(300)]
    texts = [f"some words and {n} here, or +1 (222) 555-{k % 10000:04d} and 10.0.{k % 200}.7 with {k} of them version 4.0." for k, n in enumerate(names)]
    field = skip_chain_pii.Field.fit(texts)
    text = "write to jonathan.smith77@mail.example.com now; the box jonathan.smith77@mail.example is the same, 42 apples in 3.0"
    base = skip_chain_pii.base_spans(text.replace("mail.example is", "mail_example is"))
    assert field.added("plain words 3. and 4.0 only", []) == []
    added = field.added("ask bob.stone@mail.example.com or bob.stone@mail_example.co twice", skip_chain_pii.base_spans("ask bob.stone@mail.example.com or bob.stone@mail_example.co twice"))
    assert base and all(k in skip_chain_pii.KINDS for k, *_ in added)
    assert not any("apples" in text[a:b] for _, a, b in field.added(text, base))
    likes = skip_chain_pii.skips(["4111-1111-1111-1111", "x", "4111111111111111"])
    assert likes == [(0, 2)]
    got = field.beliefs(np.array([[0.0, 3.0], [0.0, 0.0]]), [(0, 1, 2.5 * np.eye(2))])
    exact = np.exp(3) * np.exp([0, 2.5])  # by enumeration of the pair
    other = np.exp(0) * np.exp([2.5, 0])
    want = (exact + other) / (exact + other).sum()
    assert np.allclose(got[1], want, atol=0.02)


def test_pii_find(spark, odd_docs):
    got = skip_chain_pii.find(odd_docs, masked=True, keep=["lang", "source"]).collect()
    assert len(got) == 7 and all(not r["base"] for r in got)
    assert skip_chain_pii.mask("to a@b.c and 1", [("email", 3, 8)]) == "to [EMAIL] and 1"
    assert skip_chain_pii.find(empty(spark)).count() == 0


def test_pii_counts_are_those_of_base_spans(spark):
    """Spans that the field adds are in spans and in columns of their own; counts and checksum stay those of the base patterns."""
    import hashlib

    from spotlight.llm.entries import pii_digest

    span = "array<struct<kind:string,start:long,end:long>>"
    found = spark.createDataFrame([(1, [("ip", 4, 12), ("phone", 20, 30)], [("phone", 30, 38), ("email", 50, 60)]), (2, [], [("card", 0, 16)]), (3, [], [])], f"doc_id long, base {span}, added {span}")
    got = {r["doc_id"]: r for r in pii_digest(found).collect()}
    assert [[r[f"n_{k}"] for k in skip_chain_pii.KINDS] for r in (got[1], got[2], got[3])] == [[0, 1, 0, 1], [0] * 4, [0] * 4]
    assert [[r[f"added_{k}"] for k in skip_chain_pii.KINDS] for r in (got[1], got[2])] == [[1, 0, 0, 1], [0, 0, 1, 0]]
    assert got[1]["base_sha256"] == hashlib.sha256(b"ip:4:12,phone:20:30").hexdigest() and got[2]["base_sha256"] == hashlib.sha256(b"").hexdigest()
    assert got[1]["spans"] == "email:50:60,ip:4:12,phone:20:30,phone:30:38" and got[2]["spans"] == "card:0:16"


def test_pii_without_any_base_span(spark):
    texts = [f"some words and user{k}.{k % 97:02d}@mail{k % 9}.example.com here, or +1 (222) 555-{k % 10000:04d} with {k} of them version 4.0." for k in range(300)]
    field = skip_chain_pii.Field.fit(texts)
    text = "some words or 1 (222) 555-0199 with apples"
    assert skip_chain_pii.base_spans(text) == []
    docs = spark.createDataFrame([(1, text), (2, "plain words 3. and 4.0 only"), (3, None)], "doc_id long, text string")
    got = {r["doc_id"]: r for r in skip_chain_pii.find(docs, field, masked=True).collect()}
    assert any("555-0199" in text[s["start"] : s["end"]] for s in got[1]["added"]) and {s["kind"] for s in got[1]["added"]} == {"phone"}
    assert "555-0199" not in got[1]["text"] and "[PHONE]" in got[1]["text"]
    assert got[2]["text"] == "plain words 3. and 4.0 only" and got[3]["text"] is None


def test_marginals_against_enumeration():
    """Exact on trees; close on small graphs with loops, whose beliefs are compared with sums over all labellings."""
    from itertools import product

    rng = np.random.default_rng(11)
    field = skip_chain_pii.Field(np.zeros((1, 3)), np.zeros((3, 3)))
    for loops in (False, True):
        for _ in range(15):
            n = 6
            pairs = [(int(rng.integers(0, k)), k) for k in range(1, n)] + ([(0, 5), (1, 4)] if loops else [])
            edges = [(i, j, rng.normal(0, 0.7, (3, 3)) + 0.8 * np.eye(3)) for i, j in dict.fromkeys(pairs)]
            unary = rng.normal(0, 1, (n, 3))
            exact = np.zeros((n, 3))
            for y in product(range(3), repeat=n):
                w = np.exp(sum(unary[k, v] for k, v in enumerate(y)) + sum(e[y[i], y[j]] for i, j, e in edges))
                exact[range(n), y] += w
            exact /= exact.sum(1, keepdims=True)
            assert np.abs(field.beliefs(unary, edges) - exact).max() < (0.12 if loops else 2e-3)


def planted_pii(rng, k):
    """A text with base spans and what base patterns leave: a phone without its plus sign or with a number run on, an address cut short."""
    word = lambda: "".join(rng.choice("aeioulnrst") for _ in range(rng.randint(2, 8)))
    phone, mail = f"+1 ({rng.randint(200, 999)}) 555-{rng.randint(0, 9999):04d}", f"{word()}.{word()}{k}@mail{k % 7}.example.com"
    ip = f"{rng.randint(11, 99)}.{rng.randint(0, 255)}.{rng.randint(0, 255)}.{rng.randint(0, 255)}"
    parts = [(word(), 0), (mail, 0), (word(), 0), (phone, 0), (word(), 0), (ip, 0), (f"version {rng.randint(1, 9)}.0", 0), (word(), 0), (f"{rng.randint(10**15, 10**16 - 1)}x", 0)]
    extra = [[(phone[1:], 1), (word(), 0)], [(phone, 1), (ip, 0), (word(), 0)], [(mail[: mail.index("@") + 8], 1), (word(), 0)], [(word(), 0), (str(k), 0)]][k % 4]
    text, spans = "", []
    for part, hidden in parts + extra:
        if hidden:
            spans.append((len(text), len(text) + len(part)))
        text += part + " "
    return text, spans


def test_field_finds_what_base_patterns_leave():
    """Held-out precision and recall of added spans, by characters."""
    rng = random.Random(21)
    field = skip_chain_pii.Field.fit([planted_pii(rng, 4 * k + 3)[0] for k in range(400)])  # texts that hide nothing
    hit = wrong = missed = 0
    for k in range(400, 700):
        text, spans = planted_pii(rng, k)
        base = skip_chain_pii.base_spans(text)
        covered = {i for _, a, b in base for i in range(a, b)}
        want = {i for a, b in spans for i in range(a, b) if text[i].isalnum()} - covered
        got = {i for _, a, b in field.added(text, base) for i in range(a, b) if text[i].isalnum()}
        hit, wrong, missed = hit + len(got & want), wrong + len(got - want - covered), missed + len(want - got)
    assert hit / (hit + wrong) >= 0.9 and hit / (hit + missed) >= 0.5, (hit, wrong, missed)


def test_skip_links_reach_every_repeat_and_extension():
    names = ["bob.stone@mail.example", "bob.stone@mail.example-archive.internal.net", "bob.stone@mail.example.co"]
    assert skip_chain_pii.skips(names) == [(0, 2)]
    rng = random.Random(13)
    keys = sorted({"".join(rng.choice("ab") for _ in range(rng.randint(4, 12))) for _ in range(300)})
    want = {(i, j) for i, a in enumerate(keys) for j, b in enumerate(keys) if a != b and b.startswith(a) and len(a) >= 0.8 * len(b)}
    assert set(skip_chain_pii.skips(keys)) == {tuple(sorted(e)) for e in want} and want
    field = skip_chain_pii.Field(np.zeros((1, 5)), np.zeros((5, 5)))
    for repeats in (2, 3, 40):
        unary = np.zeros((repeats, 5))
        unary[0, 1] = 8.0
        p = field.marginals(["555-0101"] * repeats, unary, [])[1:, 1]
        assert np.allclose(p, p[0], atol=1e-3) and p[0] > 0.74
    line = [(k, k + 1, 2.5 * np.eye(5)) for k in range(29)]  # evidence must cross a long chain
    unary = np.zeros((30, 5))
    unary[0, 1] = 50.0
    step = np.exp(2.5 * np.eye(5))
    exact = np.linalg.matrix_power(step / step.sum(0), 12)[0, 0]
    assert np.allclose(field.beliefs(unary, line)[12, 1], exact, atol=1e-3)


# op 5
def brute_join(rows, n, percent):
    sets = {}
    for i, t in rows:
        w = (t or "").encode().lower().split()
        sets.setdefault(i, []).append({tuple(w[k : k + n]) for k in range(len(w) - n + 1)} if len(w) >= n else ({tuple(w)} if w else set()))
    root = {i: i for i in sets}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    flat = [(i, s) for i, own in sets.items() for s in own]
    for k, (i, s) in enumerate(flat):
        for j, t in flat[:k]:
            if s and t and i != j:
                both = len(s & t)
                if 100 * both >= percent * (len(s) + len(t) - both):
                    a, b = find(i), find(j)
                    root[max(a, b)] = min(a, b)
    return {i: find(i) for i in sets}, {(i, len(s)) for i, s in flat}


@pytest.mark.parametrize("n,percent", [(4, 85), (5, 80)])
def test_fragment_join(spark, words, n, percent):
    rng = random.Random(11)
    rows, k = [], 0
    for _ in range(60):
        base = [rng.choice(words) for _ in range(rng.choice([1, 2, 5, 8, 20, 60, 200]))]
        for _ in range(rng.choice([1, 1, 2, 6])):
            w = list(base)
            for _ in range(rng.choice([0, 0, 1, 2, 4])):
                w[rng.randrange(len(w))] = rng.choice(words)
            rows.append((k, rng.choice([str.upper, str])(" ".join(w))))
            k += 1
    rows += [(k, ""), (k + 1, None), (k + 2, " \t"), (k + 3, rows[0][1]), (k + 3, rows[0][1])]
    got = fragment_join.join(spark.createDataFrame(rows, "doc_id long, text string"), n, percent).collect()
    roots, sizes = brute_join(rows, n, percent)
    assert len(got) == len(rows)
    assert {r["doc_id"]: r["component_id"] for r in got} == roots
    assert {(r["doc_id"], r["n_shingles"]) for r in got} == sizes


def test_fragment_join_odd(spark, odd_docs):
    got = fragment_join.join(odd_docs).collect()
    assert len(got) == 7
    by = defaultdict(set)
    for r in got:
        by[r["doc_id"]].add(r["component_id"])
    assert by == {1: {1}, 2: {2}, 3: {3}, None: {None}, 4: {1}, 5: {5}}
    assert fragment_join.join(empty(spark)).count() == 0


# op 6
def test_targets(spark):
    rows = [("a", 100), ("b", 10), ("c", 1000), ("d", 0), (None, 50)]
    got = {r["source"]: r["target"] for r in source_mix.targets(spark.createDataFrame(rows, "source string, source_size long")).collect()}
    left, weights = dict(rows), {"a": 5.0, "b": 2.0, "c": 1.0, "d": 5.0, None: 2.0}
    want, open_ = {}, set(weights)
    while True:  # share, stop those above, share again
        level = (sum(left.values()) - sum(want.values())) / sum(weights[s] for s in open_)
        over = {s for s in open_ if level * weights[s] > 3 * left[s]}
        if not over:
            break
        want |= {s: 3.0 * left[s] for s in over}
        open_ -= over
    want |= {s: level * weights[s] for s in open_}
    assert got == pytest.approx(want)


def test_permutation(spark):
    n = 97
    rows = spark.range(n).select(source_mix.permuted(F.col("id"), F.lit(n), F.lit(5)).alias("p")).collect()
    assert sorted(r["p"] for r in rows) == list(range(n)) and [r["p"] for r in rows] != list(range(n))


def test_mix(spark, words):
    rng = random.Random(6)
    rows = [(i, " ".join(rng.choice(words) for _ in range(rng.choice([0, 3, 200, 900]))), "en", rng.choice(["a", "a", "a", "b", "c", None])) for i in range(300)]
    docs = spark.createDataFrame(rows, DOCS)
    mix = source_mix.mix(docs)
    got = mix.documents().collect()
    assert len(got) == 300
    size = {i: len(t.split()) for i, t, *_ in rows}
    taken = defaultdict(int)
    for r in got:
        assert r["size"] == size[r["doc_id"]] and 0 <= r["taken"] <= 3 * r["size"]
        taken[r["source_size"], r["target"]] += r["taken"]
    assert all(abs(t - target) <= 0.03 * target + 200 for (_, target), t in taken.items())
    assert {tuple(r) for r in source_mix.mix(docs).documents().collect()} == {tuple(r) for r in got}
    texts = defaultdict(int)
    own = dict((r[0], r[1].split()) for r in rows)
    for r in mix.texts(docs).collect():
        w = r["text"].split()
        assert set(w) <= set(own[r["doc_id"]])
        texts[r["doc_id"]] += len(w)
    assert all(texts[r["doc_id"]] == r["taken"] for r in got)


def test_mix_tells_equal_texts_of_sources_apart(spark, words):
    rng = random.Random(8)
    rows = []
    for k in range(120):
        text = " ".join(rng.choice(words) for _ in range(150))
        rows += [(k, text, "en", s) for s in rng.sample(["a", "b", "c", None], 3)]
    docs = spark.createDataFrame(rows, DOCS)
    mix = source_mix.mix(docs)
    want, got = defaultdict(int), defaultdict(int)
    size = {s: sum(150 for r in rows if r[3] == s) for s in ("a", "b", "c", None)}
    by_size = {(v, t): s for s, v in size.items() for t in [r["target"] for r in mix.sources.collect() if r["source"] == s]}
    for r in mix.documents().collect():
        want[by_size[r["source_size"], r["target"]]] += r["taken"]
    for r in mix.texts(docs).collect():
        got[r["source"]] += len(r["text"].split())
    assert got == want


def test_mix_odd(spark, odd_docs):
    assert source_mix.mix(odd_docs).documents().count() == 7
    assert source_mix.mix(empty(spark)).documents().count() == 0


# op 7
def test_language_accuracy(spark):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    train, held = docs.where("doc_id % 2 = 0"), docs.where("doc_id % 2 = 1")
    model = language_fusion.fit(train.withColumn("label", F.col("lang")))
    blind = held.withColumn("declared", F.col("lang")).withColumn("lang", F.lit(None).cast("string"))
    got = language_fusion.of_documents(blind, model).join(blind.select("doc_id", "declared"), "doc_id")
    share = got.agg(F.avg((F.col("language") == F.col("declared")).cast("double"))).first()[0]
    assert share >= 0.97
    assert held.join(language_fusion.of_documents(held, model), "doc_id").where("not accepted and n_chars > 40").count() <= 0.02 * held.count()


def test_languages_of_rare_and_long_rows(spark):
    rng = random.Random(14)
    say = lambda letters, n: " ".join("".join(rng.choice(letters) for _ in range(5)) for _ in range(n))
    rows = [(k, say("abcdefg", 8), "aa", "h") for k in range(6000)] + [(6000, say("hijklm", 10), "bb", "h"), (6001, say("nopqrs", 12000), "cc", "h")]
    docs = spark.createDataFrame(rows, DOCS)
    assert language_fusion.fit(docs.withColumn("label", F.col("lang"))).languages == ["aa", "bb", "cc"]
    got = {r["doc_id"]: r["language"] for r in language_fusion.of_documents(docs).where("doc_id >= 5999").collect()}
    assert got == {5999: "aa", 6000: "bb", 6001: "cc"}
    assert sum(language_fusion.quotas({"a": 10**9, "b": 3, "c": 700}, 2000).values()) <= 2000
    assert language_fusion.quotas({"a": 10**9, "b": 3, "c": 700}, 2000)["b"] == 3


def test_language_odd(spark, odd_docs):
    got = language_fusion.of_documents(odd_docs).collect()
    assert len(got) == 7 and not any(r["accepted"] for r in got if r["doc_id"] in (2, 3))
    assert language_fusion.of_documents(empty(spark)).count() == 0


def plain_fuse(rows, n, smooth=5.0, least=0.5):
    """Posterior of rows (host, declared, suffix, scores, n_bytes) by dictionaries and sums."""
    from math import exp, log

    best = [max(range(n), key=lambda k: (r[3][k], -k)) if max(r[3]) > 0 and r[4] > 0 else None for r in rows]

    def counts(key):
        out = defaultdict(lambda: [0.0] * n)
        for r, b in zip(rows, best):
            if b is not None and key(r) is not None:
                out[key(r)][b] += 1
        return out

    every = counts(lambda r: 0)[0]
    base = [(c + 1) / (sum(every) + n) for c in every]
    part = lambda h, k: None if h is None else ".".join(h.split(".")[-k:])
    tld, site, host = counts(lambda r: part(r[0], 1)), counts(lambda r: part(r[0], 2)), counts(lambda r: r[0])
    up = lambda c, prior: [(x + smooth * p) / (sum(c) + smooth) for x, p in zip(c, prior)]
    said = {i: counts(lambda r, i=i: r[i]) for i in (1, 2)}
    out = []
    for r, b in zip(rows, best):
        prior = base
        if r[0] in host:
            prior = up(host[r[0]], up(site[part(r[0], 2)], up(tld[part(r[0], 1)], base)))
        total = [r[3][k] + log(prior[k]) for k in range(n)]
        for i in (1, 2):
            if r[i] in said[i]:
                kinds = len(said[i]) + 1
                total = [t + log((said[i][r[i]][k] + 1) / (every[k] + kinds)) for k, t in enumerate(total)]
        p = [exp(t - max(total)) for t in total]
        p = [x / sum(p) for x in p]
        k = p.index(max(p))
        out.append((k, max(p)) if b is not None and max(p) >= least else None)
    return out


def test_language_fusion_against_plain_posterior(spark):
    rng = random.Random(19)
    hosts = ["a.de", "b.de", "www.b.de", "x.co.uk", "y.co.uk", "z.com", None]
    rows = [(rng.choice(hosts), rng.choice(["de", "en", "fr", None]), rng.choice(["de", "uk", None]), [rng.choice([-1.0, 0.0, 0.5, 1.0, 3.0]) for _ in range(3)], rng.choice([0, 5, 9])) for _ in range(150)]
    df = spark.createDataFrame([(k, *r) for k, r in enumerate(rows)], "key long, host string, declared string, suffix string, scores array<double>, n_bytes long")
    names = ["de", "en", "fr"]
    got = {r["key"]: r for r in language_fusion.fuse(df, names).collect()}
    for k, want in enumerate(plain_fuse(rows, 3)):
        if want is None:
            assert (got[k]["language"], got[k]["accepted"]) == ("und", False)
        else:
            assert got[k]["accepted"] and got[k]["probability"] == pytest.approx(want[1], rel=1e-9)
            assert got[k]["language"] == names[want[0]] or want[1] == pytest.approx(0.5)


def test_language_of_pages(spark):
    rng = random.Random(23)
    say = lambda letters, n: " ".join("".join(rng.choice(letters) for _ in range(5)) for _ in range(n))
    docs = spark.createDataFrame([(k, say("abcde" if k % 2 else "vwxyz", 12), "aa" if k % 2 else "zz", "h") for k in range(200)], DOCS)
    model = language_fusion.fit(docs.withColumn("label", F.col("lang")))
    page = lambda lang, letters, n: f"<html lang='{lang}'><head><style>vwxyz {{}}</style><script>vwxyz vwxyz</script></head><body><p>{say(letters, n)}</p><!-- vwxyz --></body></html>"
    rows = [(k, f"http://a.{'aa' if k % 2 else 'zz'}/p{k}", page("aa" if k % 2 else "zz", "abcde" if k % 2 else "vwxyz", 10)) for k in range(60)]
    rows += [(100, "http://a.aa/x", page("aa", "av", 1)), (101, None, page("zz", "vwxyz", 30)), (102, "http://a.aa/e", None), (103, "no url", ""), (None, "http://a.zz/", page("zz", "vwxyz", 9)), (105, "http://b.aa/long", page("aa", "abcde", 60000)), (1, rows[1][1], rows[1][2])]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string").withColumn("key", F.lit("clash")).withColumn("host", F.lit(1))
    got = defaultdict(list)
    for r in language_fusion.of_pages(pages, model).collect():
        got[r["page_id"]].append(r)
    assert sum(map(len, got.values())) == len(rows) and len(got[1]) == 2
    assert all(got[k][0]["language"] == ("aa" if k % 2 else "zz") for k in range(2, 60))
    assert got[100][0]["language"] == "aa" and got[101][0]["language"] == "zz" and got[None][0]["language"] == "zz" and got[105][0]["language"] == "aa"
    assert not got[102][0]["accepted"] and not got[103][0]["accepted"]
    assert language_fusion.of_pages(pages.limit(0), model).count() == 0


# op 8
def test_boundaries():
    rng = np.random.default_rng(8)
    for n, most in ((1, 0), (5, 3), (400, 100_000), (300, 300)):
        v = np.sort(rng.integers(0, most + 1, n))
        b = elias_fano_tokens.Boundaries.of(v, int(v[-1]))
        assert b.span(0, n).tolist() == v.tolist() and [b.select(i) for i in range(n)] == v.tolist()
        for _ in range(20):
            i, j = sorted(rng.integers(0, n + 1, 2))
            assert b.span(i, j).tolist() == v[i:j].tolist()
    # superblock counts and all: far below the 64 bits of a plain offset
    assert 8 * (len(b.low) + len(b.high) + 4 * len(b.ranks)) <= n * (3 + max(0, np.log2(max(most / n, 1)))) + 16


def test_token_files(spark, odd_docs):
    path = vocabulary("word_bpe_49k.json")
    got = sorted(elias_fano_tokens.through_files(odd_docs, path).collect(), key=lambda r: r["start"])
    enc, at = Encoder(path), 0
    texts = defaultdict(list)
    for r in odd_docs.collect():
        texts[r["doc_id"]].append(enc.whole(r["text"] or "") + b"\x01\0\0\0")
    for r in got:
        assert bytes(r["ids"]) in texts[r["doc_id"]] and r["start"] == at and r["n_tokens"] == len(r["ids"]) // 4
        at += r["n_tokens"]
    assert [r["doc_id"] for r in got] == [None, 1, 2, 3, 4, 4, 5]
    assert elias_fano_tokens.through_files(empty(spark), path).count() == 0


def test_token_lookup(spark, odd_docs, tmp_path):
    path = vocabulary("word_bpe_49k.json")
    enc = Encoder(path)
    elias_fano_tokens.write(odd_docs, path, str(tmp_path / "t"))
    wanted = spark.createDataFrame([(5,), (4,), (99,), (None,), (3,)], "k long")
    got = sorted((r["doc_id"], bytes(r["ids"])) for r in elias_fano_tokens.lookup(spark, str(tmp_path / "t"), wanted).collect())
    assert got == sorted((r["doc_id"], enc.whole(r["text"] or "") + b"\x01\0\0\0") for r in odd_docs.where("doc_id in (3, 4, 5)").collect())


# op 9
def test_align():
    rng = random.Random(2)
    for _ in range(200):
        a = [rng.choice("abcdefgh") for _ in range(rng.randint(0, 12))]
        b = [rng.choice("abcdefgh") for _ in range(rng.randint(0, 12))]
        pairs = license_align.align(a, b)
        assert all(a[i] == b[j] for i, j in pairs)
        assert all(p[0] < q[0] and p[1] < q[1] for p, q in zip(pairs, pairs[1:]))
    assert license_align.rising([(0, 3), (1, 1), (2, 2), (3, 0), (4, 5)]) == [(1, 1), (2, 2), (4, 5)]


def test_license_scan(spark, odd_docs):
    tool = license_align.Scanner()
    for name, text in license_align.TEMPLATES.items():
        found = tool.scan(f"some words before it. {text} and words after")
        assert name in {f[0] for f in found}, name
        best = next(f for f in found if f[0] == name)
        assert best[3] == 1.0 and f"some words before it. {text}"[best[1] :].startswith(text[:10])
    long = license_align.TEMPLATES["mit"].split()
    assert "mit" in {f[0] for f in tool.scan(" ".join(w for k, w in enumerate(long) if k % 9))}
    assert tool.scan("the license of the version is public and free") == []
    got = license_align.scan(odd_docs).collect()
    assert len(got) == 7 and not any(r["n_licenses"] for r in got)
    assert license_align.scan(empty(spark)).count() == 0


LIKES = {
    "Released under the BSD License.": "bsd-notice",
    "Licensed under the MIT License.": "mit-notice",
    "Licensed under CC BY 4.0.": "cc-by-4.0-notice",
    "Licensed under CC BY-SA 4.0": "cc-by-sa-4.0-notice",
    "Licensed under CC BY-NC 4.0": "cc-by-nc-4.0-notice",
    "This work is licensed under the GNU General Public License, version 2.": "gpl-2.0-notice",
    "This work is licensed under the GNU General Public License, version 3.0.": "gpl-3.0-notice",
    "This work is licensed under the GNU Lesser General Public License, version 3.": "lgpl-3.0-notice",
    "Licensed under the Mozilla Public License, Version 2.0.": "mpl-2.0-notice",
    "Released under the Foo License.": None,
    "Licensed under the Apache License, Version 1.1.": None,
}


def lcs(a, b):
    best = [0] * (len(b) + 1)
    for x in a:
        row = [0]
        for j, y in enumerate(b):
            row.append(best[j] + 1 if x == y else max(best[j + 1], row[-1]))
        best = row
    return best[-1]


def test_license_scan_against_longest_common_subsequence():
    """Notices with words changed, in other text: found where most words are left, and never with more words than a plain alignment aligns."""
    rng = random.Random(31)
    tool = license_align.Scanner()
    names = ["mit", "apache-2.0", "isc", "zlib", "unlicense", "gpl", "bsd-2-clause"]
    for _ in range(60):
        name = rng.choice(names)
        own = [w for w, *_ in license_align.words(license_align.TEMPLATES[name])]
        keep = {own[k] for k in tool.needed[name]}
        share = rng.choice([0.03, 0.1, 0.5])
        changed = [w if w in keep or rng.random() > share else rng.choice(["zzz", "", "qq ww"]) for w in own]
        noise = lambda n: [rng.choice(["lorem", "ipsum", "dolor", "mit", "software"]) for _ in range(n)]
        text = " ".join(noise(rng.randint(0, 40)) + changed + noise(rng.randint(0, 40)))
        most = lcs([w for w, *_ in license_align.words(text)], own) / len(own)
        found = [c for n, _, _, c in tool.scan(text) if n == name]
        assert all(c <= most + 1e-9 for c in found)
        if share <= 0.1 and most >= 0.86:
            assert found and max(found) >= most - 0.06, (name, share, most, found)
        if most < 0.8:
            assert not found


def test_license_repeats_of_a_trigger_cost_little():
    import time

    tool = license_align.Scanner()
    began = time.process_time()
    assert tool.scan("mit " * 20000 + "sublicense " * 20000) == []
    assert time.process_time() - began < 2
    many = tool.scan("Released under the MIT License. " * 50)
    assert [n for n, *_ in many] == ["mit-notice"] * 50 and all(c == 1 for *_, c in many)


@pytest.mark.parametrize("text", LIKES)
def test_license_of_like_wording(text):
    found = license_align.Scanner().scan(f"some words. {text} and words after")
    assert [f[0] for f in found] == ([LIKES[text]] if LIKES[text] else [])


def test_license_conditions_of_two_and_three_clauses():
    tool = license_align.Scanner()
    for name in ("bsd-2-clause", "bsd-3-clause"):
        assert [f[0] for f in tool.scan(license_align.TEMPLATES[name])] == [name]


# op 10
def test_arc_versions():
    for version in (1, 2):
        raw = arc_to_warc.arc_header(version) + arc_to_warc.arc_record(version, "http://a b/", b"one\ntwo") + arc_to_warc.arc_record(version, None, b"")
        got = list(arc_to_warc.read_arc(raw))
        assert [(v, f["URL"], b) for v, f, b in got] == [(version, b"http://a%20b/", b"one\ntwo"), (version, b"-", b"")]
    with pytest.raises(ValueError):
        list(arc_to_warc.read_arc(arc_to_warc.arc_header(1) + b"u 0 20000101000000 t 99\nshort"))


def test_versions_take_turns_in_archives_of_many_records():
    rows = [(k, f"http://x/{k}", b"b" * (k % 5), None) for k in range(11)]
    archives = arc_to_warc.legacy_archives(rows)
    assert [mine for _, mine in archives] == [rows[0::2], rows[1::2]]
    for version, (raw, mine) in enumerate(archives, 1):
        got = list(arc_to_warc.read_arc(raw))
        assert [(v, b) for v, _, b in got] == [(version, r[2]) for r in mine]
        if version == 2:  # offsets lead to the records
            for (_, f, _), r in zip(got, mine):
                assert raw[int(f["Offset"]) :].startswith(r[1].encode())


def test_archives(spark):
    big, small = "é" * 600, "tiny"
    rows = [(1, "http://x/1", big), (2, "http://x/2", big), (5, None, big), (3, "http://x/3", small), (4, "http://x/4", small), (6, "u", None), (7, "u", ""), (None, "u", big), (5, "u", big)]
    df = spark.createDataFrame(rows, "page_id long, url string, html string").withColumn("digest", F.lit("clash")).withColumn("kept", F.lit(1))
    got = arc_to_warc.through_archives(df).collect()
    assert len(got) == len(rows)
    for r in got:
        raw = next((h or "") for i, _, h in rows if i == r["page_id"]).encode()
        assert (r["payload_bytes"], r["payload_digest"]) == (len(raw), hashlib.sha1(raw).hexdigest())
        revisit = r["page_id"] in (1, 2, None)
        assert (r["record_type"], r["refers_to"]) == (("revisit", 5) if revisit else ("response", None))
    assert arc_to_warc.through_archives(spark.createDataFrame([], "page_id long, url string, html string")).count() == 0


def test_fragment_join_sends_no_more_with_more_ranges(spark):
    """What the share step ships must not grow with the number of ranges, which grows with the input."""
    rng = random.Random(3)
    rows = [(k, " ".join(f"w{rng.randint(0, 300)}" for _ in range(300))) for k in range(600)] + [(None, "a b c d e"), (5, "a b c d e"), (5, "a b c d e"), (7, None)]
    docs = spark.createDataFrame(rows, "doc_id long, text string").withColumn("text", F.col("text").cast("binary")).coalesce(1)

    def volume(ranges):
        sent = fragment_join.sent_grams(docs, 4, ranges)
        return sent.agg(F.sum(sum(F.coalesce(F.length(c), F.lit(0)) for c, kind in sent.dtypes if kind == "binary"))).first()[0]

    assert 500_000 < volume(200) < 1.1 * volume(1)
    # shared may differ by chance matches of 32 bits
    few, many = (sorted(map(str, fragment_join.shared_share(docs, 4, ranges).drop("shared").collect())) for ranges in (1, 200))
    assert few == many and len(few) == 603
