"""The training-data operators against brute force and exact round trips, with odd rows."""

import collections
import hashlib
import random
import re
import zlib

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

WORD = re.compile(r"[^\x20\x09-\x0D]+")
LOWER = str.maketrans({chr(c): chr(c + 32) for c in range(65, 91)})
DOCS = "doc_id long, text string, lang string, source string, n_chars long"


@pytest.fixture(scope="module")
def texts():
    """Copies, near copies, shared passages, null, empty, short and very long texts."""
    rnd = random.Random(5)
    words = ["".join(rnd.choice("abcdeé") for _ in range(rnd.randint(1, 6))) for _ in range(400)]
    base = [" ".join(rnd.choice(words) for _ in range(rnd.randint(1, 200))) for _ in range(30)]
    passage = " ".join(rnd.choice(words) for _ in range(60))
    out = [None, "", "   ", "\n\n", "a", "a b", "A B", "a b c", "a b c d", "x " * 500, base[0], base[0], base[0].upper()]
    out += base
    for i in range(40):  # near copies of one long text
        w = (base[1] + " " + base[2] + " " + passage).split(" ")
        for _ in range(i % 6):
            w[rnd.randrange(len(w))] = "changed"
        out.append("  ".join(w))
    out += [f"{base[3]} {passage} {base[4]}", f"{passage}\n{base[5]}", " ".join(rnd.choice(words) for _ in range(20_000))]
    return out


@pytest.fixture(scope="module")
def docs(spark, texts):
    rows = [(i, t, ["en", "fr", None][i % 3], ["s1", "s2", "s1", None][i % 4], len(t or "")) for i, t in enumerate(texts)]
    return spark.createDataFrame(rows, DOCS).repartition(5).withColumn("key", F.lit("clash")).withColumn("token", F.lit(1))


@pytest.fixture(scope="module")
def no_docs(docs):
    return docs.limit(0)


def shingle_set(text, k):
    w = WORD.findall((text or "").translate(LOWER))
    return frozenset(tuple(w[i : i + k]) for i in range(len(w) - k + 1)) if len(w) >= k else frozenset([tuple(w)] if w else [])


@pytest.mark.parametrize("k,num", [(4, 85), (5, 80)])
def test_ngram_join_equals_brute_force(docs, texts, k, num):
    from refweft.llm.ngram_join import jaccard_components

    sets = [shingle_set(t, k) for t in texts]
    parent = list(range(len(sets)))

    def find(i):
        while parent[i] != i:
            i = parent[i]
        return i

    for i, a in enumerate(sets):
        for j in range(i):
            if a and sets[j] and 100 * len(a & sets[j]) >= num * len(a | sets[j]):
                x, y = find(i), find(j)
                parent[max(x, y)] = min(x, y)
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in jaccard_components(docs, k, num, 100).collect()}
    assert got == {i: (len(s), find(i)) for i, s in enumerate(sets)}


def test_ngram_join_of_nothing(no_docs):
    from refweft.llm.ngram_join import jaccard_components

    assert jaccard_components(no_docs).count() == 0


def test_prefix_length_keeps_every_similar_set():
    from refweft.llm.ngram_join import prefix_length

    for n in range(1, 300):
        assert n - prefix_length(n, 85, 100) + 1 == -(-85 * n // 100)


@pytest.mark.parametrize("window", [35, 50])
def test_repeats_equal_brute_force(docs, texts, window):
    from refweft.llm.substrings import remove_repeats

    words = [WORD.findall(t or "") for t in texts]
    seen = collections.Counter(tuple(w[i : i + window]) for w in words for i in range(len(w) - window + 1))
    for r in remove_repeats(docs, window).collect():
        w = words[r.doc_id]
        gone = {j for i in range(len(w) - window + 1) if seen[tuple(w[i : i + window])] > 1 for j in range(i, i + window)}
        kept = [x for i, x in enumerate(w) if i not in gone]
        assert (r.n_words, r.n_removed) == (len(w), len(gone))
        assert r.kept_sha256 == hashlib.sha256(" ".join(kept).encode()).hexdigest()
        assert r.kept_text is None or WORD.findall(r.kept_text) == kept


def test_batches_are_held_against_sorted_runs(spark):
    """Postings found batch by batch equal those of all batches at once, with compaction and reopening in between."""
    from refweft.llm.substrings import FingerprintIndex

    rnd = random.Random(2)
    batches = [[(rnd.randrange(60), 100 * b + rnd.randrange(9), rnd.randrange(4)) for _ in range(40)] for b in range(5)]
    batches.append([(7, 900 + i, 0) for i in range(3000)])  # a hot fingerprint
    batches[2] += batches[2][:5]  # repeated rows are one posting
    index, got = FingerprintIndex(spark, fanout=2, buckets=3), set()
    for i, rows in enumerate(batches):
        got |= {(r.key, r.place) for r in index.append(spark.createDataFrame(rows, "fp long, key long, place int")).collect()}
        if i == 2:
            assert sorted(level for level, _ in index.runs) == [0, 1]
            index = FingerprintIndex.reopen(spark, index.path)
    by = collections.defaultdict(set)
    for fp, key, place in (x for rows in batches for x in rows):
        by[fp].add((key, place))
    assert got == {x for v in by.values() if len(v) > 1 for x in v}
    assert len(index.runs) == 2 and 7 in index.hot
    plan = index.run(index.runs[0][1]).join(index.run(index.runs[1][1]).hint("merge"), "fp")._jdf.queryExecution().executedPlan().toString()
    assert "Exchange" not in plan
    index.drop()


def test_repeats_do_not_hang_on_ids(spark):
    from refweft.llm.substrings import remove_repeats, without_repeats

    p, q = " ".join(f"p{i}" for i in range(60)), " ".join(f"q{i}" for i in range(60))
    rows = [(1, f"{p} one", "k"), (2, f"{p} two", "k"), (None, f"{p} three", "k"), (5, "other", "k"), (5, f"head {p}", "k"), (None, q, "k"), (6, f"{q} x {q}", "k"), (7, None, "k"), (8, "", "k"), (None, "lone text", "k")]
    docs = spark.createDataFrame(rows, "doc_id long, text string, kept_text string")
    got = sorted((r.doc_id or 0, r.n_words, r.n_removed) for r in remove_repeats(docs, 50).collect())
    assert got == sorted([(1, 61, 60), (2, 61, 60), (0, 61, 60), (5, 1, 0), (5, 61, 60), (0, 60, 60), (6, 121, 120), (7, 0, 0), (8, 0, 0), (0, 2, 0)])
    left = sorted((r.doc_id or 0, r.text or "", r.kept_text) for r in without_repeats(docs, 50).collect())
    assert left == sorted([(1, "one", "k"), (2, "two", "k"), (0, "three", "k"), (5, "other", "k"), (5, "head", "k"), (6, "x", "k"), (7, "", "k"), (8, "", "k"), (0, "lone text", "k")])


def test_links_do_not_hang_on_ids(spark):
    from refweft.llm.ngram_join import jaccard_components, one_per_component

    a, b = " ".join(f"a{i}" for i in range(60)), " ".join(f"b{i}" for i in range(60))
    rows = [(1, a), (1, b), (2, f"{a} x"), (3, f"{b} y"), (None, a), (None, "sole one two three four"), (4, None), (4, ""), (9, "c"), (9, "c")]
    docs = spark.createDataFrame(rows, "doc_id long, text string").withColumn("row", F.lit(1)).withColumn("component_id", F.lit("x"))
    got = sorted(((r.doc_id or 0, r.n_shingles, r.component_id or 0) for r in jaccard_components(docs).collect()))
    assert got == sorted([(1, 56, 1), (1, 56, 1), (2, 57, 1), (3, 57, 1), (0, 56, 1), (0, 1, 0), (4, 0, 4), (4, 0, 4), (9, 1, 9), (9, 1, 9)])
    stay = one_per_component(docs)
    assert stay.columns == docs.columns
    assert sorted((r.doc_id or 0, r.text or "") for r in stay.collect()) == sorted([(1, a), (1, b), (0, "sole one two three four"), (4, ""), (4, ""), (9, "c"), (9, "c")])


def test_quality_counts_and_guards(docs, texts, no_docs):
    from refweft.llm.quality import assess, keep_passing

    got = {r.doc_id: r for r in assess(docs).collect()}
    assert len(got) == len(texts)
    for i, t in enumerate(texts):
        t, r = t or "", got[i]
        w = WORD.findall(t)
        lines = [x for x in t.split("\n") if WORD.search(x)]
        grams = collections.Counter(tuple(w[j : j + 3]) for j in range(len(w) - 2))
        rep = {x for j in range(len(w) - 2) if grams[tuple(w[j : j + 3])] > 1 for x in (j, j + 1, j + 2)}
        assert (r.n_words, r.word_chars, r.n_symbols) == (len(w), sum(map(len, w)), sum(c in "#*$%&|<>" for c in t))
        assert (r.n_dup_lines, r.n_repeat_words) == (len(lines) - len(set(lines)), len(rep))
        assert r.base_failed == (len(w) < 50 or 100 * len(rep) > 50 * len(w))
        assert not (r.base_failed and r.kept)
        assert (r.word_js is None) == (len(w) < 100) and (r.char_js is None) == (len(t) < 200)
    kept = {r.doc_id for r in keep_passing(docs).collect()}
    assert kept == {i for i, r in got.items() if r.kept}
    assert assess(no_docs).count() == 0 and keep_passing(no_docs).columns == no_docs.columns


def test_js_distance_bounds():
    from refweft.llm.quality import js_distance

    p = np.array([[1, 0], [1, 1], [0, 3]])
    assert np.allclose(js_distance(p, np.array([2, 0])), [0, 0.55795, 1], atol=1e-4)


def test_targets_by_water_filling(spark):
    from refweft.llm.mixing import source_targets

    sizes = {"a": 10, "b": 1000, "c": 5, "d": 500, None: 0, "é": 77}
    rows = source_targets(spark.createDataFrame(list(sizes.items()), "source string, source_size long")).collect()
    got = {r.source: r.target for r in rows}
    order = [*sorted((x for x in sizes if x is not None), key=lambda x: x.encode()), None]
    weight = {x: (5, 2, 1)[i % 3] for i, x in enumerate(order)}
    full, rest = {}, set(order)
    while True:
        left = sum(sizes.values()) - sum(full.values())
        want = {x: left * weight[x] / sum(weight[y] for y in rest) for x in rest}
        above = [x for x in rest if want[x] > 3 * sizes[x]]
        if not above:
            break
        full |= {x: 3 * sizes[x] for x in above}
        rest -= set(above)
    assert got == pytest.approx(full | want)


def test_mix_is_whole_repeatable_and_near_its_targets(docs, texts, no_docs):
    from refweft.llm.mixing import mix

    rows = mix(docs, sort_rows=7, bins=4).collect()
    assert sorted(map(tuple, rows)) == sorted(map(tuple, mix(docs.repartition(2), sort_rows=7, bins=4).collect()))
    assert sorted(r.doc_id for r in rows) == list(range(len(texts)))
    by = collections.defaultdict(list)
    for r in rows:
        assert r.size == len(WORD.findall(texts[r.doc_id] or "")) and r.taken == r.size * r.n_times <= 3 * r.size
        by[r.target].append(r)
    for target, group in by.items():
        assert abs(sum(r.taken for r in group) - target) <= max(r.size for r in group)
    assert mix(no_docs).count() == 0


def test_bounds_are_optimal():
    import itertools

    from refweft.llm.packing import optimal_bounds

    lengths = np.array([*range(1, 40, 3), 100, 170, 500])
    counts = np.random.default_rng(1).integers(1, 50, len(lengths))

    def padding(bounds):
        return sum(c * (min(b for b in bounds if b >= n) - n) for n, c in zip(lengths, counts, strict=True))

    for k in (1, 2, 3, 4):
        best = min(padding([*c, lengths[-1]]) for c in itertools.combinations(lengths[:-1], k - 1))
        assert padding(optimal_bounds(lengths, counts, k)) == best


def test_batches_fill_their_budget(docs, texts, no_docs):
    from refweft.llm.mixing import n_words
    from refweft.llm.packing import pack

    rows = pack(docs, n_words(F.col("text")), n_buckets=4, budget=600, shard_rows=9).collect()
    assert sorted(r.doc_id for r in rows) == list(range(len(texts)))
    batches = collections.defaultdict(list)
    for r in rows:
        assert r.length <= r.bucket_len and r.padding == r.bucket_len - r.length
        batches[r.batch_id].append(r)
    short = collections.Counter()
    for group in batches.values():
        size = group[0].bucket_len
        assert {(r.bucket_len, r.batch_docs) for r in group} == {(size, len(group))}
        assert len(group) <= max(1, 600 // max(size, 1))
        short[size] += len(group) < max(1, 600 // max(size, 1))
    assert max(short.values()) <= 1
    assert pack(no_docs, n_words(F.col("text"))).count() == 0


def test_token_files_hold_the_library_ids(docs, texts, no_docs):
    from refweft import _tokenizer_assets
    from refweft.llm.token_files import TokenShard, read_token_files, write_token_files
    from tokenizers import Tokenizer

    path = _tokenizer_assets.path("byte_bpe_50k.json")
    library = Tokenizer.from_file(path)
    folder, manifest = write_token_files(docs, path)
    got = {r.doc_id: r for r in read_token_files(folder, manifest).collect()}
    start = 0
    for i, t in enumerate(texts):
        ids = np.array([*library.encode(t or "", add_special_tokens=False).ids, 0], dtype="<u4")
        assert (got[i].start, got[i].n_tokens, got[i].ids_crc32) == (start, len(ids), zlib.crc32(ids.tobytes()))
        start += len(ids)
    first = TokenShard(folder, min(r.shard for r in manifest.collect()))
    assert first.ids.dtype == np.dtype("<u2") and first.offsets.dtype == np.dtype("<i8")
    assert read_token_files(*write_token_files(no_docs, path)).count() == 0


def test_pieces_equal_whole_texts():
    from refweft import _tokenizer_assets
    from refweft.llm.token_files import PieceEncoder
    from refweft.llm.words import slices
    from tokenizers import Tokenizer

    path = _tokenizer_assets.path("byte_bpe_50k.json")
    library = Tokenizer.from_file(path)
    rnd = random.Random(3)
    parts = ["a", "b", " ", " ", "\n", " ", "é", "'s", "1", "　", "\x1c", "!", "<|endoftext|>", " ", "日", "\x85"]
    texts = ["", " ", "a ", None] + ["".join(rnd.choice(parts) for _ in range(rnd.randint(0, 40))) for _ in range(1500)]
    encode, i = PieceEncoder(path, np.dtype("<u2"), limit=1000), 0
    for s in slices(pa.array(texts), 3000):
        flat, n = encode(s, 0)
        at = 0
        for k in n.tolist():
            assert flat[at : at + k].tolist() == [*library.encode(texts[i] or "", add_special_tokens=False).ids, 0]
            at, i = at + k, i + 1
    assert i == len(texts)


def test_tiles_keep_the_payload(spark, docs, texts, no_docs):
    from refweft.llm.media import tile_features, write_tiles

    for r in tile_features(spark.read.parquet(write_tiles(docs))).collect():
        data = (texts[r.doc_id] or "").encode()
        payload = data + b" " * (-len(data) % 192 if data else 192)
        assert (r.n_bytes, r.payload_bytes, r.payload_sha256) == (len(data), len(payload), hashlib.sha256(payload).hexdigest())
        assert r.tail_crc32 == zlib.crc32(payload[-16:]) and len(r.feature) == 16
    assert tile_features(spark.read.parquet(write_tiles(no_docs))).count() == 0


def test_image_formats():
    from refweft.llm.media import area_resize, decode, decode_netpbm, difference_hash, encode_netpbm, from_npy, to_npy

    image = np.random.default_rng(0).integers(0, 256, (5, 7, 3), dtype=np.uint8)
    assert (decode(encode_netpbm(image)) == image).all() and (from_npy(to_npy(image)) == image).all()
    assert decode_netpbm(b"P1 # c\n2 2\n1 0\n0 1").tolist() == [[0, 1], [1, 0]]
    assert decode_netpbm(b"P2 2 1 255 7 9").tolist() == [[7, 9]]
    assert decode_netpbm(b"P4\n3 1\n" + bytes([0b10100000])).tolist() == [[0, 1, 0]]
    assert decode_netpbm(b"P5 1 1 65535\n" + bytes([1, 2])).tolist() == [[258]]
    row = b"".join(bytes(p[::-1]) for p in image[0]) + b"\0" * 3
    pixels = b"".join(b"".join(bytes(p[::-1]) for p in r) + b"\0" * 3 for r in image[::-1])
    assert len(row) == 24
    head = b"BM" + (54 + len(pixels)).to_bytes(4, "little") + b"\0" * 4 + (54).to_bytes(4, "little")
    head += b"".join(x.to_bytes(4, "little") for x in (40, 7, 5)) + (1).to_bytes(2, "little") + (24).to_bytes(2, "little") + b"\0" * 24
    assert (decode(head + pixels) == image).all()
    with pytest.raises(ValueError):
        decode(b"GIF89a")
    with pytest.raises(ValueError):
        decode(b"P6 9 9 255\n12")
    grey = np.arange(24, dtype=float).reshape(4, 6)
    assert np.allclose(area_resize(grey, 2, 3), grey.reshape(2, 2, 3, 2).mean(axis=(1, 3)))
    assert np.isclose(area_resize(grey, 3, 5).mean(), grey.mean())
    assert difference_hash(np.tile(np.arange(90, 0, -10), (8, 1))) == "f" * 16


def test_licences(docs, texts, spark):
    from refweft.llm.licences import Matcher, TEMPLATES, bigrams, dice, scan

    own = ["Prose here.\nReleased under the MIT License.\nMore.", TEMPLATES[14][1].replace("publish, ", ""), "licensed under", TEMPLATES[15][1].replace(". ", ".\n"), None, ""]
    rows = {r.doc_id: r for r in scan(spark.createDataFrame(list(enumerate(own)), "doc_id long, text string")).collect()}
    assert [rows[i].best_licence for i in range(6)] == ["MIT", "MIT", None, "ISC", None, None]
    assert rows[0].best_dice == 1.0 and rows[0].best_kind == "line" and 0.9 < rows[1].best_dice < 1
    matcher = Matcher(TEMPLATES, 0.8)
    gpl = dict(TEMPLATES)["GPL-3.0"]
    cuts = [gpl.index(" This program is distributed"), gpl.index(" See the GNU")] if " This program is distributed" in gpl else [200, 400]
    parts = [gpl[: cuts[0]], gpl[cuts[0] : cuts[1]].strip(), gpl[cuts[1] :].strip()]
    for text in ("Some prose of the file.\n\n" + "\n\n".join(parts) + "\n\nMore prose follows here.", "first line\n" + "\n".join(parts) + "\nlast line of it"):
        hit = max(matcher.matches(text), key=lambda h: h[0])
        assert hit[1:3] == ("GPL-3.0", "run") and hit[0] > 0.99
        assert scan(spark.createDataFrame([(1, text)], "doc_id long, text string")).first().best_kind == "run"
    for r in scan(docs).collect():
        assert r.n_matches == len(matcher.matches(texts[r.doc_id] or ""))
    assert dice(bigrams("a b c"), bigrams("A, b! c d")) == pytest.approx(0.8)


def test_archives_reassemble(spark):
    from refweft.llm.warc import chunked, dechunk, read_archives, write_archives

    big, other = "x" * 50_000, "é" * 700
    pages = [(1, "u", big), (2, "u\r\nv", big), (3, "u", "s"), (4, "v", "s"), (5, None, None), (None, "z", big), (7, "w", other), (8, "w", other), (8, "w", other)]
    df = spark.createDataFrame(pages, "page_id long, url string, html string").repartition(3).withColumn("digest", F.lit(1))
    got = read_archives(write_archives(df, segment=900)).collect()
    assert len(got) == len(pages)
    for r in got:
        want = {(p[2] or "").encode() for p in pages if p[0] == r.page_id}
        assert (r.payload is None and r.record_type == "revisit") or bytes(r.payload) in want
        assert r.payload_digest in {hashlib.sha1(x).hexdigest() for x in want} and r.payload_bytes in set(map(len, want))
    kinds = {r.page_id: (r.record_type, r.refers_to) for r in got}
    assert kinds == {1: ("revisit", 2), 2: ("response", None), 3: ("response", None), 4: ("response", None), 5: ("response", None), None: ("response", None), 7: ("revisit", 8), 8: ("response", None)}
    assert dechunk(chunked(b"q" * 20_001, 999)) == b"q" * 20_001 and dechunk(chunked(b"")) == b""
    with pytest.raises(ValueError):
        dechunk(b"5\r\nab")
    assert read_archives(write_archives(df.limit(0))).count() == 0


def test_archive_faults_are_found():
    from refweft.llm.warc import _Message, page_records, records

    parts = list(page_records("n", 1, "u", b"p" * 5000, hashlib.sha1(b"p" * 5000).hexdigest(), None, 1000))
    read = [next(records(x)) for x in parts]
    total = int(read[-1][0]["warc-segment-total-length"])

    def message(keep):
        m = _Message("o")
        for i in keep:
            h, block = read[i]
            m.add({"number": i + 1, "total": total if i == len(read) - 1 else None, "kind": h["warc-type"], "page_id": 1, "url": "u", "digest": hashlib.sha1(b"p" * 5000).hexdigest(), "refers_to": None, "block": block})
        return m.page()

    assert message(range(len(read)))["payload"] == b"p" * 5000
    with pytest.raises(ValueError):
        message([0, 2])
    with pytest.raises(ValueError):
        message(range(len(read) - 1))


PAGE = "<html><head><title>t</title><style>p{{}}</style></head><body><header>Site</header><nav><a>m</a></nav><div class='cookie-notice'>We</div>{extra}<main><h1>T &amp; {n}</h1><p>One<br>two <b>three {n}</b><p>Four</main><div class=comments><p>c</p></div><form>f</form><footer>x</footer></body></html>"


def test_main_text_of_single_pages():
    from refweft.llm.html_text import extract

    assert extract(PAGE.format(extra="", n=1), None) == "T & 1\n\nOne two three 1\n\nFour"
    assert extract("", None) == "" and extract("plain <b>t", None) == "plain t"
    assert extract("<div><p>a<div>b</div>c</div><p", None) == "a\n\nb\n\nc"
    assert extract("<div>" * 5000 + "deep", None) == "deep"
    inside = "<article><header class=entry-header><h1>T</h1></header><p class=promo-lead>lead</p><p id=comment-policy>policy</p><p>x <math><mi>y</mi></math></p><div class=related-header>kept</div><div class=share-buttons>s</div><aside>a</aside><section id=comments><article class=comment>no</article></section></article>"
    assert extract(f"<body><nav>n</nav>{inside}</body>", None) == "T\n\nlead\n\npolicy\n\nx y\n\nkept"
    assert extract("<header>Site</header><div class=post><header class=post-header><h1>H</h1></header><p>words</p></div><div class=footer>f</div>", None) == "H\n\nwords"


def test_wrappers_are_induced(spark):
    from refweft.llm.html_text import extract, extract_pages

    plain = "<body><div class=box>Same on all pages of the host</div><div class=text><p>Story number {n} tells it.</p><p>Read on tomorrow</p><p>End {n}</p></div><div class=tags>t{n}</div></body>"
    rows = [(i, "http://a.example/x", plain.format(n=i)) for i in range(8)] + [(90, None, None), (91, "nohost", ""), (91, "http://b.example", "<p>x</p>")]
    rows += [(100 + i, "http://copy.example", plain.format(n=0)) for i in range(5)]  # copies of one page tell nothing
    got = collections.defaultdict(list)
    for r in extract_pages(spark.createDataFrame(rows, "page_id long, url string, html string").repartition(3)).collect():
        got[r.page_id].append((r.text, r.n_chars))
    assert got[3] == [("Story number 3 tells it.\n\nEnd 3", 31)]
    assert got[90] == [("", 0)] and sorted(got[91]) == [("", 0), ("x", 1)]
    assert got[100] == got[104] and got[100][0][0] == extract(plain.format(n=0), None) != got[3][0][0]


def test_induction_finds_the_article_without_names(spark):
    """Pages whose tags and classes say nothing: wrappers give what the marked pages give."""
    from refweft.llm.html_text import extract, extract_pages

    pages = [r for r in spark.read.parquet("/root/testdata/sf0.01/pages.parquet").collect() if r.html]
    bare = [(r.page_id, r.url, re.sub(r"<(/?)(article|nav|footer)>", r"<\1div>", r.html).replace('class="ad"', 'class="z"')) for r in pages]
    want = {r.page_id: extract(r.html, None) for r in pages}
    alone = {i: extract(html, None) for i, _, html in bare}
    got = {r.page_id: r.text for r in extract_pages(spark.createDataFrame(bare, "page_id long, url string, html string")).collect()}
    right = sum(got[i] == want[i] for i in want)
    assert sum(got[i] != alone[i] for i in want) > len(want) // 20
    assert right > sum(alone[i] == want[i] for i in want) and right >= 0.9 * len(want), (right, len(want))


def test_simple_tree_matching():
    from refweft.llm.html_text import align, parse, skeleton

    a = skeleton(parse("<body><div class=a>x</div><ul><li>1</li><li>2</li></ul><p>k</p></body>"))[0]
    b = skeleton(parse("<body><ul><li>1</li></ul><h1>new</h1><p>k</p></body>"))[0]
    size, pairs = align(a, b)
    assert size == 5 == len(pairs)
    assert align(a, a)[0] == len(align(a, a)[1])


def test_stages_take_odd_rows(spark):
    """Null and repeated ids, null texts and sources, columns of clashing names, and empty tables, through every stage."""
    import corpus_pipeline

    word = [f"w{i}" for i in range(60)]
    rows = [(i, " ".join(word[i % 7 :] + [f"own{i}x{j}" for j in range(30)]), "en", ["a", None][i % 2], 1) for i in range(12)]
    rows += [(None, "none " * 3, None, None, None), (3, None, "en", "a", 0), (3, "", "xx", "b", 0), (None, " ".join(word), None, "b", 5), (5, rows[5][1], "en", "a", 1)]
    docs = spark.createDataFrame(rows, DOCS)
    for name in ("copy", "kept_text", "row", "n_times", "key", "batch", "order", "lang_"):
        docs = docs.withColumn(name, F.lit("mine"))
    for table in (docs, docs.limit(0)):
        for name, stage in corpus_pipeline.STAGES:
            out = stage(spark, table, "")
            got = out.collect()
            if name != "length_buckets":
                assert out.columns == docs.columns and all(r["copy"] == r.kept_text == r.row == "mine" for r in got)
            assert len(got) <= 3 * len(rows) and (table is docs or not got)
    kept = corpus_pipeline.near_duplicates(spark, docs, "").collect()
    assert sum(r.doc_id is None for r in kept) == 2 and sum(r.text is None for r in kept) == 1


def test_verdicts_equal_brute_force(spark):
    """Both distances and the verdict, with a language of its own judged by a join, from plain counts."""
    from refweft.llm.quality import RULES, _CLASS, assess

    rnd = random.Random(8)
    voc = {x: [x + "".join(rnd.choice("abcdefgh") for _ in range(3)) for _ in range(90)] for x in ("p", "q", "r")}
    rows = [(i, " ".join(rnd.choice(voc[x]) for _ in range(140)), x) for i, x in enumerate("pppppqqqrr")] + [(90, " ".join(rnd.choice(voc["q"]) for _ in range(140)), "p"), (91, "12 " * 120, None), (92, None, "r"), (93, "short one", "p")]
    table = spark.createDataFrame(rows, "doc_id long, text string, lang string")

    def classes(t):
        return np.bincount([c for c in _CLASS[np.frombuffer(t.encode(), np.uint8)] if c >= 0], minlength=11).astype(float) if t else np.zeros(11)

    def js(p, q):
        p, q = p / max(p.sum(), 1), q / max(q.sum(), 1)
        m = (p + q) / 2
        return np.sqrt(sum((x[x > 0] * np.log2(x[x > 0] / m[x > 0])).sum() for x in (p, q)) / 2)

    for limit in (256, 1):
        got = {r.doc_id: r for r in assess(table, broadcast_languages=limit, n_common=90).collect()}
        assert len(got) == len(rows)
        for i, t, lang in rows:
            own = [x for _, x, y in rows if lang is None or y == lang]
            ref = sum((classes(x) for x in own), np.zeros(11))
            words = collections.Counter(w for x in own for w in WORD.findall((x or "").translate(LOWER)))
            mine = collections.Counter(WORD.findall((t or "").translate(LOWER)))
            if len(words) <= 90:  # all words are common ones
                keys = sorted(words)
                far = js(np.array([mine[k] for k in keys], float), np.array([words[k] for k in keys], float)) if t else 0
                assert (got[i].word_js is None) == (mine.total() < 100)
                assert got[i].word_js is None or abs(got[i].word_js - far) < 1e-9
            if got[i].char_js is not None:
                assert abs(got[i].char_js - js(classes(t), ref)) < 1e-9
            fails = got[i].base_failed or (got[i].char_js or 0) > RULES["max_char_js"] or (got[i].word_js or 0) > RULES["max_word_js"]
            assert got[i].kept == (not fails)


def test_mix_takes_the_least_keys(spark):
    """The choice by the keys' order, rebuilt in plain Python from the keys that Spark draws."""
    from refweft.llm.mixing import mix, text_weight

    rnd = random.Random(11)
    rows = [(i, " ".join(rnd.choice(["ab", "c$d", "#", "efg"]) for _ in range(rnd.randint(1, 30))), rnd.choice(["a", "b", "c"])) for i in range(400)]
    table = spark.createDataFrame(rows, "doc_id long, text string, source string")
    u = (F.shiftrightunsigned(F.xxhash64("doc_id", "text", F.lit(7)), 11) + 0.5) / float(1 << 53)
    draw = {r.doc_id: r.k for r in table.select("doc_id", (-F.log(u) / text_weight(F.col("text"))).alias("k")).collect()}
    got = {r.doc_id: r for r in mix(table, sort_rows=5, bins=8).collect()}
    for source in "abc":
        mine = sorted((i for i, _, s in rows if s == source), key=lambda i: draw[i])
        target, size = got[mine[0]].target, got[mine[0]].source_size
        epochs, before = int(target // size), 0
        rest = target - epochs * size
        crossed = False
        for i in mine:
            fits = before + got[i].size / 2 <= rest
            if not fits and not crossed and before < rest:
                crossed = True  # makes room for those after it
                assert got[i].n_times == epochs
                continue
            assert got[i].n_times == epochs + fits, i
            before += got[i].size


def test_pipeline_runs_over_everything(spark, sf_dir):
    import corpus_pipeline

    n = spark.read.parquet(f"{sf_dir}/documents.parquet").count()
    rows = corpus_pipeline.run(spark, sf_dir)
    assert {"doc_id", "bucket_len", "batch_id"} <= set(rows.columns) and 0 < rows.count() <= 3 * n
    assert len(corpus_pipeline.STAGES) == 5
