"""Each operator on awkward rows (nulls, empty and long texts, ties, repeats, clashing columns, no rows) and against brute force."""

import base64
import collections
import hashlib
import random
import re
import zlib

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from llm import components as C
from llm import license_scan, matroska, near_dedup, packing, pii, prefix_bpe, quality_classifier, quality_rules, quotation, spark_util, substring_dedup, superminhash, textkernel

WORD = re.compile(r"[^\x20\x09-\x0D]+")
LOWER = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def prose(seed, n):
    rng = random.Random(seed)
    return " ".join(rng.choice("the of and to a in is that it for river stone light garden window paper evening mountain quiet letter small bridge".split()) for _ in range(n))


LONG = prose(99, 30_000)
AWKWARD = [None, "", " \t\n ", "one", "One", "two words", "x" * 5000, "é ß 日本 😀 end", LONG, LONG, "a\x00b c", "| > # $", prose(1, 60), prose(1, 60), prose(1, 60) + " tail"]


@pytest.fixture(scope="module")
def docs(spark):
    """Repeated ids and texts, and columns whose names clash with those of the operators."""
    rows = [(i, t, "en", "s", 0, i, "x") for i, t in enumerate(AWKWARD)]
    return spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long, rank long, spans string").repartition(3)


@pytest.fixture(scope="module")
def nothing(docs):
    return docs.where("doc_id < 0")


def by_id(df):
    return {r["doc_id"]: r for r in df.collect()}


def test_long_batches_come_in_slices(monkeypatch):
    monkeypatch.setattr(spark_util, "BATCH_BYTES", 1000)
    texts = [None, "", "a" * 5000, *["b" * n for n in range(60)]]
    batch = pa.RecordBatch.from_arrays([pa.array(range(len(texts))), pa.array(texts)], names=["doc_id", "text"])
    parts = list(spark_util._halves(batch))
    assert [x for p in parts for x in p.column("text").to_pylist()] == texts and all(p.num_rows == 1 or p.nbytes <= 1000 for p in parts) and len(parts) > 3


def test_word_kernel():
    texts = [t or "" for t in AWKWARD]
    import pyarrow as pa

    raw, off = textkernel.utf8_column(pa.array([*AWKWARD]))
    start, end, hashes, first = textkernel.words(raw, off, False)
    data = raw.tobytes()
    for i, t in enumerate(texts):
        assert [data[a:b].decode() for a, b in zip(start[first[i] : first[i + 1]], end[first[i] : first[i + 1]])] == WORD.findall(t)
    seen = {}
    for a, b, h in zip(start, end, hashes):
        assert seen.setdefault(int(h), data[a:b]) == data[a:b]


def test_op1_round_trip(docs, nothing):
    for lacing in matroska.LACING:
        for n in (1, 8, 9, 129, 700):
            payload = bytes(random.Random(n).randrange(256) for _ in range(192 * n))
            data = matroska.write_pcm(payload, lacing=lacing)
            file = matroska.parse(data)
            assert matroska.payload_of(data, file) == payload and file.complete and file.doc_type == "matroska"
            assert [p[4] for p in file.packets] == [24_000_000 * k for k in range(n)]
            assert all(data[at : at + 4] == b"\x1f\x43\xb6\x75" for _, _, at in file.cues) and len(file.cues) == -(-n // (16 if lacing == "none" else 128))
    out = by_id(matroska.summaries(matroska.encode_texts(docs)))
    for i, t in enumerate(AWKWARD):
        raw = (t or "").encode()
        payload = raw + b" " * (max(192, -(-len(raw) // 192) * 192) - len(raw))
        assert out[i]["n_bytes"] == len(raw) and out[i]["payload_sha256"] == hashlib.sha256(payload).hexdigest() and out[i]["tail_crc32"] == zlib.crc32(payload[-16:]) and out[i]["error"] is None
    assert matroska.packets(matroska.encode_texts(docs)).groupBy("doc_id").count().count() == len(AWKWARD)
    assert matroska.summaries(matroska.encode_texts(nothing)).count() == 0


def test_op1_structures(spark):
    """Unequal frames under Xiph and EBML lacing, block groups, unknown sizes, voids, cut files, junk."""
    frames = [b"a" * 300, b"", b"b" * 255, b"c" * 3, b"d" * 1000]
    blocks = [matroska.element(matroska.SIMPLE, b"\x81\x00\x05" + bytes([matroska.LACING[k] << 1]) + matroska._laced(frames, k)) for k in ("xiph", "ebml")]
    group = matroska.element(matroska.GROUP, matroska.element(matroska.BLOCK, b"\x82\xff\xfe\x00zz") + matroska.element(matroska.REFERENCE, b"\x01"))
    void = matroska.element(0xEC, b"\0" * 9)
    inner = matroska.element(matroska.TIME, b"\x0a") + void + blocks[0] + group + blocks[1]
    open_cluster = matroska.CLUSTER.to_bytes(4, "big") + b"\x01" + b"\xff" * 7 + inner
    segment = matroska.SEGMENT.to_bytes(4, "big") + b"\x01" + b"\xff" * 7
    data = matroska.element(matroska.EBML, matroska.element(matroska.DOC_TYPE, b"webm")) + segment + void + open_cluster + matroska.element(matroska.CLUSTER, matroska.element(matroska.TIME, b"\x64") + blocks[0])
    file = matroska.parse(data)
    assert [data[p[6] : p[6] + p[7]] for p in file.packets] == [*frames, b"zz", *frames, *frames]
    assert [p[4] for p in file.packets[:6]] == [15_000_000] * 5 + [8_000_000] and not file.packets[5][5] and file.packets[-1][1] == 1
    assert not matroska.parse(data[:-400]).complete
    with pytest.raises(ValueError):
        matroska.parse(b"no container")
    media = spark.createDataFrame([(1, bytearray(b"junk")), (2, None), (3, bytearray(data))], "doc_id long, media binary")
    assert matroska.packets(media).count() == 16
    assert by_id(matroska.summaries(media.withColumn("n_bytes", F.lit(0).cast("long"))))[1]["error"]


def test_op2_packs_whole_documents(docs, nothing):
    from llm import _tokenizer_assets
    from tokenizers import Tokenizer

    path = _tokenizer_assets.path("byte_bpe_50k.json")
    tokenizer = Tokenizer.from_file(path)
    tokenizer.encode_special_tokens = True
    out = packing.pack_documents(docs, path).collect()
    for i, t in enumerate(AWKWARD):
        ids = [*tokenizer.encode(t or "", add_special_tokens=False).ids, 2]
        pieces = sorted((r for r in out if r["doc_id"] == i), key=lambda r: r["piece"])
        assert [r["start"] for r in pieces] == list(np.cumsum([0, *[r["length"] for r in pieces]])[:-1]) and sum(r["length"] for r in pieces) == len(ids)
        assert len(pieces) == -(-len(ids) // 1024) and all(r["length"] == 1024 for r in pieces[1:])
        assert all(r["ids_crc32"] == zlib.crc32(np.array(ids[r["start"] : r["start"] + r["length"]], "<u4").tobytes()) for r in pieces)
    sequences = collections.defaultdict(list)
    for r in out:
        sequences[r["sequence_id"]].append((r["offset"], r["length"]))
    for parts in sequences.values():
        parts.sort()
        assert [o for o, _ in parts] == list(np.cumsum([0, *[n for _, n in parts]])[:-1]) and sum(n for _, n in parts) <= 1024
    assert packing.pack_documents(nothing, path).count() == 0


def test_op2_added_tokens_as_in_the_library():
    from llm import _tokenizer_assets
    from tokenizers import Tokenizer

    path = _tokenizer_assets.path("byte_bpe_50k.json")
    for text in ("a <|endoftext|> b", "<|endoftext|>", "x<|endoftext|><|endoftext|>\n y", "no <|endoftext| here"):
        assert list(packing.encoder(path).encode_to_numpy(text, allowed_special="all")) == Tokenizer.from_file(path).encode(text, add_special_tokens=False).ids


@pytest.mark.parametrize("score", ["norm", "dot"])
def test_op2_plan_keeps_every_capacity(score):
    rng = random.Random(4)
    histogram = {rng.randint(1, 100): rng.randint(1, 50) for _ in range(40)}
    for docs, cost in ((100, 10_000), (3, 10_000), (100, 4_000)):
        few = {k: v for k, v in histogram.items() if k * k <= cost}
        intervals, n = packing.plan(few, 100, docs, cost, score)
        bins = collections.defaultdict(list)
        for length, low, high, first, per, offset in intervals:
            for r in range(low, high):
                bins[first + (r - low) // per].append((offset + (r - low) % per * length, length))
        assert len(bins) == n and sum(len(b) for b in bins.values()) == sum(few.values())
        for b in bins.values():
            b.sort()
            assert [o for o, _ in b] == list(np.cumsum([0, *[x for _, x in b]])[:-1])
            assert sum(x for _, x in b) <= 100 and len(b) <= docs and sum(x * x for _, x in b) <= cost
        if docs == 100 and cost == 10_000 and score == "norm":
            assert n <= 1.08 * sum(k * v for k, v in few.items()) / 100 + 1
    with pytest.raises(ValueError):
        packing.plan({101: 1}, 100, 10, 10_000)


def fewest(pieces, tokens, docs, cost):
    """The least number of sequences, by trying every way to place each piece."""
    best = len(pieces)

    def place(k, bins):
        nonlocal best
        if len(bins) >= best:
            return
        if k == len(pieces):
            best = len(bins)
            return
        for i, b in enumerate(bins):
            if b not in bins[:i] and sum(b) + pieces[k] <= tokens and len(b) < docs and sum(x * x for x in b) + pieces[k] ** 2 <= cost:
                place(k + 1, [*bins[:i], tuple(sorted((*b, pieces[k]))), *bins[i + 1 :]])
        place(k + 1, [*bins, (pieces[k],)])

    place(0, [])
    return best


def test_op2_document_and_cost_capacities_bind():
    rng = random.Random(8)
    for _ in range(40):
        pieces = sorted((rng.randint(5, 60) for _ in range(8)), reverse=True)
        loose = fewest(pieces, 100, 8, 10_000)
        for docs, cost in ((8, 10_000), (2, 10_000), (8, 3_600)):
            least = fewest(pieces, 100, docs, cost)
            _, n = packing.plan(dict(collections.Counter(pieces)), 100, docs, cost)
            assert loose <= least <= n <= least + 1
    assert packing.plan({10: 8}, 100, 2, 10_000)[1] == 4 and packing.plan({10: 8}, 100, 8, 200)[1] == 4 and packing.plan({10: 8}, 100, 8, 10_000)[1] == 1


@pytest.fixture(scope="module")
def bpe():
    from llm import _tokenizer_assets
    import tiktoken

    path = _tokenizer_assets.path("byte_bpe_50k.tiktoken")
    ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, open(path, "rb"))}
    return path, _tokenizer_assets.PATTERN, tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})


def test_op3_equals_the_library(docs, nothing, bpe):
    path, pattern, library = bpe
    out = by_id(prefix_bpe.decode_column(prefix_bpe.encode_column(docs, path, pattern), path))
    for i, t in enumerate(AWKWARD):
        assert np.frombuffer(out[i]["ids"], "<u4").tolist() == library.encode_ordinary(t or "") and bytes(out[i]["bytes"]) == (t or "").encode()
    assert prefix_bpe.encode_column(nothing, path, pattern).count() == 0


def test_op3_edits_and_unique_last_tokens(bpe):
    path, pattern, library = bpe
    codec, rng = prefix_bpe.codec(path), random.Random(8)
    for word in (" understanding", "aaaaaaaa", " naïve", "日本語"):
        data = word.encode()
        table = codec.table(data)
        for end in range(1, len(data) + 1):
            fits = [t for n in range(1, end + 1) if (t := codec.ranks.get(data[end - n : end])) is not None and (codec._reachable[t] if n == end else codec.follows(table[end - n - 1], t))]
            assert fits == [table[end - 1]] == [codec.merged(data[:end])[-1]]
    text = prefix_bpe.EditableText(codec, pattern, prose(5, 300))
    text.redone = 0
    for _ in range(60):
        a = rng.randint(0, len(text.text))
        b = min(len(text.text), a + rng.randint(0, 6))
        text.replace(a, b, rng.choice(["", "'ll", " ", "x", "\n\n", "ing", "é"]))
        assert text.ids() == library.encode_ordinary(text.text)
    text.append(" more")
    assert text.ids() == library.encode_ordinary(text.text) and text.redone < 60 * 60


def sets_of(text, size):
    words = WORD.findall((text or "").translate(LOWER))
    return {tuple(words[i : i + size]) for i in range(max(1, len(words) - size + 1))} if words else set()


def classes_of(texts, size):
    sets = {i: sets_of(t, size) for i, t in texts.items()}
    parent = {i: i for i in texts}

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for a in sets:
        for b in sets:
            if a < b and sets[a] and sets[b] and 100 * len(sets[a] & sets[b]) >= 80 * len(sets[a] | sets[b]):
                x, y = sorted((find(a), find(b)))
                parent[y] = x
    return {i: find(i) for i in texts}


def test_op4_superminhash_estimates():
    rng = np.random.default_rng(1)
    for overlap in (0.2, 0.5, 0.8):
        got = []
        for k in range(12):
            both = rng.integers(0, 1 << 63, 300, dtype=np.uint64)
            n = int(300 * overlap)
            a, b = both[: (300 + n) // 2], both[(300 - n) // 2 :]
            two = superminhash.signatures(np.concatenate([a, b]), np.repeat([0, 1], [len(a), len(b)]), 2, 160, seed=k)
            got.append((two[0] == two[1]).mean())
        assert abs(np.mean(got) - overlap) < 0.04 and np.std(got) < 0.05
    one = superminhash.signatures(np.array([5], np.uint64), np.array([0]), 2, 64)
    assert sorted(np.floor(one[0])) == list(range(64)) and np.isinf(one[1]).all()


@pytest.mark.parametrize("size", [2, 5])
def test_op4_equals_brute_force(spark, docs, nothing, size):
    rng, texts = random.Random(7), {}
    for g in range(12):
        base = prose(g, rng.randint(30, 120)).split()
        for _ in range(rng.randint(1, 14)):  # drifting copies: neighbours are near, ends of the chain aren't
            texts[len(texts)] = " ".join(base)
            for _ in range(rng.randint(0, 4)):
                base[rng.randrange(len(base))] = rng.choice(["alpha", "beta", "gamma", f"w{rng.random()}"])
    got = by_id(near_dedup.near_duplicates(spark.createDataFrame(list(texts.items()), "doc_id long, text string").repartition(4), shingle_words=size))
    assert {i: r["component_id"] for i, r in got.items()} == classes_of(texts, size)
    assert all(got[i]["n_shingles"] == len(sets_of(t, size)) for i, t in texts.items())
    odd = by_id(near_dedup.near_duplicates(docs, shingle_words=size))
    assert {i: r["component_id"] for i, r in odd.items()} == classes_of(dict(enumerate(AWKWARD)), size)
    assert near_dedup.near_duplicates(nothing).count() == 0 and near_dedup.deduplicate(nothing).count() == 0
    kept = near_dedup.deduplicate(docs)
    assert kept.columns == docs.columns and {r["doc_id"] for r in kept.collect()} == set(classes_of(dict(enumerate(AWKWARD)), 5).values())


@pytest.mark.parametrize(("block_shingles", "block_rows"), [(100, 1000), (200_000, 3)])
def test_op4_blocks_and_levels(spark, monkeypatch, block_shingles, block_rows):
    """Many small blocks and many levels of union-find give the same groups."""
    monkeypatch.setattr(near_dedup, "BLOCK_SHINGLES", block_shingles)
    monkeypatch.setattr(near_dedup, "BLOCK_ROWS", block_rows)
    texts = {i: prose(i // 9, 60) + f" end{i}" for i in range(36)}
    got = by_id(near_dedup.near_duplicates(spark.createDataFrame(list(texts.items()), "doc_id long, text string"), shingle_words=2))
    assert {i: r["component_id"] for i, r in got.items()} == classes_of(texts, 2)
    rng = random.Random(3)
    edges = [(rng.randrange(200), rng.randrange(200)) for _ in range(150)] + [(i, i + 1) for i in range(300, 400)] + [(5, 5)]
    few = {r["node"]: r["root"] for r in C.components(spark.createDataFrame(edges, "a long, b long")).collect()}
    many = {r["node"]: r["root"] for r in C.components(spark.createDataFrame(edges, "a long, b long"), last_level=10, task_edges=40).collect()}
    assert few == many and few[400] == 300


def spans_of(text):
    out = [("email", m.start(), m.end()) for m in re.finditer(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", text)]
    out += [("ip", m.start(), m.end()) for m in re.finditer(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", text) if all(int(x) <= 255 for x in m.group().split("."))]
    for m in re.finditer(r"[0-9]([\x20-]?[0-9])+", text):
        d = re.sub("[^0-9]", "", m.group())
        if 13 <= len(d) <= 19 and sum(int(c) if i % 2 == 0 else sum(divmod(2 * int(c), 10)) for i, c in enumerate(d[::-1])) % 10 == 0:
            out.append(("card", m.start(), m.end()))
    return out + [("phone", m.start(), m.end()) for m in re.finditer(r"\+[0-9][\x20().0-9-]+[0-9]", text) if 9 <= len(re.sub("[^0-9]", "", m.group())) <= 15]


PERSONAL = [
    "a@b.c%d@e.f _x@y.z. a@b@c.de", "1.2.3.4.5.6.7.8 256.1.1.1 01.002.3.255", "4111 1111 1111 1111-4111-1111-1111-1111 and 4111-1111-1111-1111", "+1 (974) 555-3436+49 30 1234567 ++1+2 +12",
    "é@é.é a@b a@b..c", "4" * 3000, "1." * 2000 + "1", "a." * 2000 + "@" + "b." * 2000 + "c", "😀 x@y.io 😀 10.0.0.1", 'token = "04dbebab91ab85687d33eeaaf9ac699e1188f962" end', "john [at] site [dot] com, (555) 123-4567",
]


def test_op5_base_spans_and_redaction(spark, docs, nothing):
    rng = random.Random(2)
    fuzz = ["".join(rng.choice(["1", "23", "255", ".", "-", " ", "+", "(", ")", "@", "a", "b.c", "4111111111111111", "\n", "é"]) for _ in range(rng.randint(0, 40))) for _ in range(300)]
    texts = dict(enumerate([*PERSONAL, *fuzz]))
    got = by_id(pii.detect(spark.createDataFrame(list(texts.items()), "doc_id long, text string")))
    for i, t in texts.items():
        assert [(pii.KINDS[s["kind"]], s["start"], s["end"]) for s in got[i]["spans"] if s["base"]] == spans_of(t), t
    assert any(pii.KINDS[s["kind"]] == "secret" for s in got[9]["spans"])
    clean = pii.redact(docs)
    assert clean.columns == docs.columns and [by_id(clean)[i]["text"] for i in range(len(AWKWARD))] == AWKWARD
    out = by_id(pii.redact(spark.createDataFrame(list(texts.items()), "doc_id long, text string")))
    assert out[8]["text"] == "😀 [EMAIL] 😀 [IP]" and all(not spans_of(out[i]["text"]) for i in (1, 3, 8))
    assert pii.detect(nothing).count() == 0 and pii.redact(nothing).count() == 0


def test_op5_em_learns_reliability():
    rows = [(0, (1, 1, 0, 1, 1), 900), (0, (-1, -1, 0, 1, 1), 90), (0, (0, 1, 1, 1, 1), 40), (0, (0, -1, -1, -1, -1), 60)]
    model = pii.fit(rows)
    good, bad = model["reliability"]["pattern"][0], model["reliability"]["pattern"][2]
    assert good > 0.8 > bad and model == pii.fit(list(reversed(rows)))
    assert pii.fit([])["prior"] == 0.5


def test_op6_counts_and_verdicts(spark, docs, nothing):
    marked = " ".join(w + "###" for w in prose(3, 200).split())
    listed = " | ".join(["stonelight", "gardenwindow", "eveningpaper", "quietletter"][i % 4] + str(i) for i in range(120))
    shouted = prose(4, 200).upper().replace(" ", "!! ")
    texts = dict(enumerate([*AWKWARD, marked, listed, shouted, "same line here\n" * 30, prose(6, 80) + "\n\n x\n x\n"]))
    got = by_id(quality_rules.with_quality(spark.createDataFrame(list(texts.items()), "doc_id long, text string")))
    for i, t in texts.items():
        t = t or ""
        words, lines = WORD.findall(t), [x for x in t.split("\n") if WORD.search(x)]
        windows = collections.Counter(zip(words, words[1:], words[2:]))
        inside = {i + k for i, w in enumerate(zip(words, words[1:], words[2:])) if windows[w] > 1 for k in range(3)}
        assert tuple(got[i][k] for k in ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words")) == (len(words), sum(map(len, words)), len(re.findall(r"[#*$%&|<>]", t)), len(lines) - len(set(lines)), len(inside)), i
        assert got[i]["base_failed"] == (len(words) < 50 or 100 * len(inside) > 50 * len(words))
    n = len(AWKWARD)
    assert not any(got[i]["kept"] for i in (n, n + 1, n + 2, n + 3)) and not got[0]["kept"] and got[n + 4]["kept"]
    kept = quality_rules.keep_good(docs)
    assert kept.columns == docs.columns and quality_rules.with_quality(nothing).count() == 0


def test_op6_knows_more_languages(spark):
    polish = "W małym mieście nad rzeką mieszkał stary zegarmistrz, który co rano otwierał swój sklep. Ludzie mówili, że nie ma zegara, jakiego by nie naprawił. Pewnego dnia przyszła do niego dziewczyna i położyła na stole mały zegarek. Nie chodził od wielu lat, ale dla jej matki był ważny. Zegarmistrz spojrzał na niego, uśmiechnął się i powiedział, żeby wróciła za tydzień, bo to nie jest prosta sprawa."
    italian = "In una piccola città sul fiume viveva un vecchio orologiaio che ogni mattina apriva la sua bottega. La gente diceva che non c'era orologio che lui non sapesse riparare. Un giorno entrò una ragazza e mise sul tavolo un piccolo orologio. Non andava da molti anni, ma per sua madre era importante. Il vecchio lo guardò, sorrise e disse di tornare dopo una settimana, perché non era una cosa semplice da fare con le sue mani."
    got = by_id(quality_rules.with_quality(spark.createDataFrame([(1, polish), (2, italian)], "doc_id long, text string")))
    assert got[1]["kept"] and got[2]["kept"]


def test_op7_links_quotes(spark):
    rows = [
        (1, 0, "user", "Hello there, how are you today?\nSecond line of text here"), (1, 1, "assistant", "> Hello there, how are you today?\nI am fine, thanks a lot"),
        (1, 2, "user", ">> hello there how ARE you today\n> I am fine thanks a lot\nGood to hear that indeed"), (2, 0, "user", "On Monday X wrote:\n> Good to hear that indeed\nyes yes"),
        (2, 1, "assistant", None), (2, 2, "user", ""), (3, 0, "user", "> nowhere to be found at all\nok"), (3, 1, "user", "> > ok\nfine"),
    ]
    frame = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string")
    got = {(r["conv_id"], r["turn"]): r for r in quotation.conversations(frame).collect()}
    assert [(got[k]["reply_conv"], got[k]["reply_turn"], got[k]["depth"]) for k in ((1, 1), (1, 2), (2, 0))] == [(1, 0, 1), (1, 1, 2), (1, 2, 3)]
    assert got[2, 0]["clean_text"] == "yes yes" and got[1, 2]["max_level"] == 2 and (got[2, 0]["root_conv"], got[2, 0]["root_turn"]) == (1, 0)
    assert got[2, 1]["clean_text"] is None and got[2, 2]["clean_text"] == "" and got[3, 0]["reply_conv"] is None and got[3, 1]["max_level"] == 2
    order = [(r["conv_id"], r["turn"]) for r in quotation.conversations(frame).orderBy("root_conv", "root_turn", "depth", "turn").collect()]
    assert order[:4] == [(1, 0), (1, 1), (1, 2), (2, 0)]
    assert quotation.conversations(frame.unionAll(frame)).count() == 2 * len(rows) and quotation.conversations(frame.where("turn < 0")).count() == 0


def test_op7_keeps_links_to_later_conversations(spark):
    rows = [(8, 0, "user", "A line that only this one holds"), (3, 0, "user", "> A line that only this one holds\nAnd an answer to it"), (1, 0, "user", "> And an answer to it\nfine")]
    frame = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string")
    got = {r["conv_id"]: (r["reply_conv"], r["root_conv"], r["depth"]) for r in quotation.conversations(frame).collect()}
    assert got == {8: (None, 8, 0), 3: (8, 8, 1), 1: (3, 8, 2)}


@pytest.mark.parametrize("seed", [0, 1])
def test_op7_cuts_rings_only(spark, seed):
    rng = random.Random(seed)
    place = [(rng.randrange(1000), i % 3) for i in range(0, 120)]
    place = sorted(set(place), key=lambda _: rng.random())
    to = {p: place[rng.randrange(len(place))] for p in place[:100]}
    to = {p: q for p, q in to.items() if p != q}
    rings = [place[-13:], place[-15:-13]] if seed else []  # one of thirteen, one of two
    for ring in rings:
        to |= dict(zip(ring, ring[1:] + ring[:1], strict=True))
    expected = {}
    cut = set()
    for start in to:
        path = [start]
        while path[-1] in to and to[path[-1]] not in path:
            path.append(to[path[-1]])
        if path[-1] in to:
            cut.add(min(path[path.index(to[path[-1]]) :]))
    for start in to:
        now, depth = start, 0
        while now in to and now not in cut:
            now, depth = to[now], depth + 1
        if depth:
            expected[start] = (*now, depth)
    links = spark.createDataFrame([(*p, *q) for p, q in to.items()], "conv_id long, turn long, reply_conv long, reply_turn long")
    assert cut or not seed
    assert {(r["conv_id"], r["turn"]): (r["root_conv"], r["root_turn"], r["depth"]) for r in quotation.roots(links).collect()} == expected


def test_op7_finds_originals_of_other_conversations(spark):
    line = "The very line that is quoted here"
    rows = [
        (None, 0, "user", line), (2, None, "user", line), (1, 0, "user", "hello"), (1, 2, "user", f"> {line}\n{line}"), (1, 5, "user", line), (2, 4, "user", f"> {line}"),
        (3, 0, "user", line), (3, 1, "user", f"> {line}"), (4, 0, "user", line), (5, 0, "user", "> Said without an id by someone"), (None, None, "user", "Said without an id by someone"),
        (6, 1, "user", "> Only ever said here\nOnly ever said here"),
    ]
    frame = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string")
    got = {(r["conv_id"], r["turn"]): (r["reply_conv"], r["reply_turn"]) for r in quotation.conversations(frame).collect()}
    assert got[1, 2] == (3, 0) and got[2, 4] == (1, 2) and got[3, 1] == (3, 0)
    assert got[5, 0] == (None, None) and got[6, 1] == (None, None) and len(got) == len(rows)


def test_op7_equals_sql_on_answers_that_quote(spark):
    import duckdb

    source = "/root/testdata/sf0.001"
    con = duckdb.connect()
    con.sql(f"CREATE VIEW conversations AS SELECT * FROM '{source}/conversations.parquet'")
    got = quotation.op7_quotation_linking(spark, source)
    want = con.sql(quotation.ORACLE_SQL)
    order = sorted(got.columns)
    rows = got.collect()
    assert sorted(repr(tuple(r[c] for c in order)) for r in rows) == sorted(map(repr, want.select(*order).fetchall()))
    linked = [r for r in rows if r["reply_turn"] is not None]
    assert len(linked) > len(rows) / 3 and max(r["depth"] for r in rows) >= 2 and max(r["max_level"] for r in rows) == 2
    blocks = quotation.assembled(got).collect()
    assert sum(len(b["messages"]) for b in blocks) == len({(r["conv_id"], r["turn"], r["role"], r["clean_text"]) for r in rows})


def test_op7_passages_and_short_lines(spark):
    schema = "conv_id long, turn long, role string, text string, `p` string"
    rows = [
        (1, 0, "a", "The first line of a longer passage\nthat is broken here.\n\nyes", "x"), (1, 1, "b", "> The first line of a\n> longer passage that is\n> broken here.\nI see", "x"),
        (1, 2, "a", "> yes\nfine", "x"), (2, 5, "c", "> yes\nother conversation", "x"), (2, 6, "c", "> > yes\n> fine\n\nso", "x"), (None, 7, "c", "> yes", "x"), (3, 0, "c", "", None), (3, 1, "c", None, None),
    ]
    got = {(r["conv_id"], r["turn"]): r for r in quotation.conversations(spark.createDataFrame(rows, schema)).collect()}
    assert (got[1, 1]["reply_conv"], got[1, 1]["reply_turn"]) == (1, 0) and got[1, 1]["clean_text"] == "I see"  # rewrapped
    assert (got[1, 2]["reply_conv"], got[1, 2]["reply_turn"]) == (1, 0) and got[2, 5]["reply_conv"] is None and got[2, 6]["reply_conv"] is None  # short: in its own conversation only
    assert got[3, 0]["clean_text"] == "" and got[3, 1]["clean_text"] is None and len(got) == len(rows)


def test_op5_many_matches_in_one_text(spark):
    text = "".join(f"write to user{i}@mail.example.com or see sk_live_{i:06d}ABCDEFabcdef0123456789, " for i in range(3000))
    frame = spark.createDataFrame([(1, text), (2, None), (3, "")], "doc_id long, text string")
    spans = {r["doc_id"]: r["spans"] for r in pii.detect(frame).collect()}
    mails = [(m.start(), m.end()) for m in re.finditer(r"user[0-9]+@mail\.example\.com", text)]
    assert [(s["start"], s["end"]) for s in spans[1] if s["kind"] == 0] == mails and spans[2] == spans[3] == []
    cleaned = {r["doc_id"]: r["text"] for r in pii.redact(frame).collect()}
    assert cleaned[1].count("[EMAIL]") == 3000 and "@" not in cleaned[1] and cleaned[2] is None and cleaned[3] == ""


def test_op8_learns_and_sums_in_linear_time(spark, nothing):
    model = quality_classifier.FactorisationMachine(seed=3)
    rng = np.random.default_rng(0)
    model.linear[:] = rng.normal(size=model.linear.shape)
    column, value = rng.choice(len(model.linear), 20, replace=False), rng.normal(size=20)
    pairs = sum(model.factor[column[i]] @ model.factor[column[j]] * value[i] * value[j] for i in range(20) for j in range(i))
    assert model.logits(np.array([0, 20]), column, value)[0][0] == pytest.approx(model.linear[column] @ value + pairs)
    rows, labels = [], []
    for i in range(240):
        good = i % 2 == 0
        rows.append((i, prose(i, 80) if good else " ".join(w + "$$$" for w in prose(i, 80).split())))
        labels.append((i, int(good)))
    docs = spark.createDataFrame([*rows, (900, None), (901, "")], "doc_id long, text string")
    known = spark.createDataFrame([x for x in labels if x[0] < 160] + [(0, 1), (950, None)], "doc_id long, quality int")
    keyed = docs.select("doc_id", F.coalesce("text", F.lit("")).alias("text"))
    got = {r["doc_id"]: r["score"] for r in quality_classifier.score(keyed, quality_classifier.train(keyed, known)).collect()}
    assert all((got[i] >= 0.5) == bool(y) for i, y in labels if i >= 160) and 0 <= got[900] == got[901] <= 1
    assert quality_classifier.train(keyed, known.where("doc_id < 0")) is None
    assert {r["score"] for r in quality_classifier.score(keyed, None).collect()} == {0.5}
    ids = spark.range(500).select("id", quality_classifier.held_out(F.col("id")).alias("h")).collect()
    assert all(r["h"] == (zlib.crc32(str(r["id"]).encode()) % 5 == 0) for r in ids)


def test_op8_metadata(spark):
    rows = [(1, "same text", 10), (2, "same text", 100_000), (3, "same text", None), (4, "same text", -5)]
    given = quality_classifier.with_metadata(spark.createDataFrame(rows, "doc_id long, text string, n_chars long"))
    absent = quality_classifier.with_metadata(spark.createDataFrame([(5, "same text", "x")], "doc_id long, text string, label string"))
    wordy = quality_classifier.with_metadata(spark.createDataFrame([(6, "same text", "many")], "doc_id long, text string, N_Chars string"))
    model = quality_classifier.FactorisationMachine(seed=3)
    model.linear[-2:] = 1.0, -1.0
    got = {r["doc_id"]: r["score"] for r in quality_classifier.score(given.unionByName(absent).unionByName(wordy), model).collect()}
    assert got[1] < got[2] and got[3] == got[4] == got[5] == got[6] < got[1]
    trained = quality_classifier.train(given, spark.createDataFrame([(1, 0), (2, 1)], "doc_id long, quality int"))
    assert trained is not None and len(trained.linear) == quality_classifier.BUCKETS + quality_classifier.STATISTICS


def removed(texts, size):
    words = {i: WORD.findall(t or "") for i, t in texts.items()}
    low = {}
    for i in sorted(words):
        for k in range(len(words[i]) - size + 1):
            low.setdefault(tuple(words[i][k : k + size]), i)
    out = {}
    for i, w in words.items():
        gone = {k + j for k in range(len(w) - size + 1) if low[tuple(w[k : k + size])] < i for j in range(size)}
        out[i] = (len(w), len(gone), " ".join(x for k, x in enumerate(w) if k not in gone))
    return out


@pytest.mark.parametrize("size", [50, 7, 1])
def test_op9_equals_brute_force(spark, docs, nothing, size):
    rng, passage = random.Random(1), prose(77, 130).split()
    texts = dict(enumerate(AWKWARD))
    for _ in range(40):
        a, n = rng.randint(0, 60), rng.randint(1, 70)
        texts[len(texts)] = " ".join([prose(rng.random(), rng.randint(0, 90)), *passage[a : a + n], prose(rng.random(), rng.randint(0, 30)), *(passage[:60] if rng.random() < 0.3 else [])])
    frame = spark.createDataFrame(list(texts.items()), "doc_id long, text string").repartition(5)
    got = by_id(substring_dedup.repeated_windows(frame, size=size, with_text=True))
    for i, (n, gone, kept) in removed(texts, size).items():
        assert (got[i]["n_words"], got[i]["n_removed"], got[i]["kept"]) == (n, gone, kept), i
        assert got[i]["kept_sha256"] == hashlib.sha256(kept.encode()).hexdigest() and sum(x["end"] - x["start"] for x in got[i]["intervals"]) == gone
    cut = substring_dedup.remove_repeats(docs, size=size)
    assert cut.columns == docs.columns and cut.count() == docs.count() and substring_dedup.repeated_windows(nothing).count() == 0


def test_op10_templates_and_phrases(spark, docs, nothing):
    a = license_scan.Automaton("permission [[is hereby]] granted to {{3}} for use")
    words = lambda s: s.split()
    assert a.match(words("permission granted to for use"), 0) == 5 and a.match(words("permission is hereby granted to any one person for use now"), 0) == 10
    assert a.match(words("permission is granted to for use"), 0) is None and a.match(words("permission granted to a b c d for use"), 0) is None
    with pytest.raises(ValueError):
        license_scan.Automaton("{{3}}")
    full = lambda label: re.sub(r"\{\{(\d+)\}\}", "Ann Other", next(t for n, t in license_scan.TEMPLATES if n == label).replace("[[", "").replace("]]", ""))
    mit, bsd = full("mit"), full("bsd-3-clause")
    texts = {
        0: "Licensed under CC BY-NC 4.0. Licensed under CC BY-NC 4.0.", 1: "This work is licensed under the GNU General Public License, version 3.", 2: "apache licensed", 3: "GNU general public\nLicense", 4: mit.replace(" ", "  ").upper(),
        5: mit.replace("merge", "melt"), 6: "x " + bsd, 7: None,
    }
    got = by_id(license_scan.scan(spark.createDataFrame(list(texts.items()), "doc_id long, text string")))
    assert [got[i]["labels"] for i in range(8)] == ["cc-by,cc-by-nc-4.0", "gpl,gpl-3.0", "", "gpl", "mit", "mit", "bsd-3-clause", ""]
    assert (got[0]["n_base"], got[0]["first_word"], got[0]["last_word"], got[0]["score"]) == (2, 2, 9, 1.0) and got[2]["first_word"] is None and got[5]["score"] < 0.05 and got[4]["score"] == 1.0
    assert by_id(license_scan.scan(spark.createDataFrame([(0, bsd.replace("merchantability", "sale"))], "doc_id long, text string")))[0]["labels"] == ""
    for label, template in license_scan.TEMPLATES:  # every licence accepts its own wording, whatever stands in its regions
        words_of = re.sub(r"\{\{\d+\}\}", "Ann", template.replace("[[", "").replace("]]", "")).lower().split()
        assert license_scan.Automaton(template).match(words_of, 0) is not None, label
    every = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")
    odd = by_id(license_scan.scan(docs))
    table = spark.read.parquet("/root/testdata/sf0.001/documents.parquet")
    found = by_id(license_scan.scan(table))
    for r in table.collect():  # the base scan by plain search
        w = every.findall((r["text"] or "").translate(LOWER))
        at = sorted((k, label) for phrase, label in license_scan.PHRASES for k in range(len(w)) if w[k : k + len(phrase.split())] == phrase.split())
        want = (len(w), len(at), at[0][0] if at else None, at[-1][0] if at else None, ",".join(sorted({x for _, x in at})))
        f = found[r["doc_id"]]
        assert (f["n_words"], f["n_base"], f["first_word"], f["last_word"], f["base_labels"]) == want and set(f["base_labels"].split(",")) <= set(f["labels"].split(","))
    assert all(odd[i]["n_words"] == len(every.findall((t or "").translate(LOWER))) for i, t in enumerate(AWKWARD)) and license_scan.scan(nothing).count() == 0
