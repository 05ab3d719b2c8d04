"""Operators on texts, against plain versions of what they should do."""

import re
import zlib
from collections import Counter, defaultdict

import numpy as np
import pytest
import xxhash
from hypothesis import given, settings
from hypothesis import strategies as st

from linkveil.llm import langid, lines, orcstore, packing, pieces, quality, secrets, simhash, tokens

WHITE = " \t\n\x0b\x0c\r"
texts = st.text(alphabet=st.sampled_from(list("ab cdE.,\n\t é|<>'0193") + [" ", "\n"]), max_size=80)


def key(line):
    return "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in line.strip(WHITE))


def plain_lines(rows):
    """The contract of line dedup, read literally; a null id sorts last."""
    holders = defaultdict(set)
    big = 2**63 - 1
    for doc, text in rows:
        for line in (text or "").split("\n"):
            if len(key(line)) >= 10:
                holders[key(line)].add(big if doc is None else doc)
    out = []
    for doc, text in rows:
        own = (text or "").split("\n")
        gone = [len(key(x)) >= 10 and len(holders[key(x)]) > 1 and min(holders[key(x)]) != (big if doc is None else doc) for x in own]
        out.append((doc, "\n".join(x for x, g in zip(own, gone, strict=True) if not g), len(own), sum(gone)))
    return Counter(out)


@pytest.mark.parametrize("options", [{}, {"broadcast_bytes": 0}, {"broadcast_bytes": 0, "probes_per_task": 2, "shard_keys": 1}])
def test_line_dedup(docs, options):
    got = Counter((r["doc_id"], r["text"], r["n_lines"], r["n_dropped"]) for r in lines.dedup_lines(docs, **options).collect())
    assert got == plain_lines([(r["doc_id"], r["text"]) for r in docs.collect()])


def test_line_dedup_table_keeps_columns(docs, none):
    got = lines.dedup_table(docs)
    assert got.columns == docs.columns and got.count() == docs.count()
    assert all(r["n_chars"] == len(r["text"]) for r in got.collect())
    assert lines.dedup_table(none).count() == 0


def test_line_dedup_on_given_table(spark):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    want = plain_lines([(r["doc_id"], r["text"]) for r in docs.select("doc_id", "text").collect()])
    for options in ({}, {"broadcast_bytes": 0, "probes_per_task": 50, "shard_keys": 20}):
        assert Counter((r["doc_id"], r["text"], r["n_lines"], r["n_dropped"]) for r in lines.dedup_lines(docs, **options).collect()) == want


def test_minimal_perfect_hash():
    h = np.random.default_rng(1).integers(-(2**63), 2**63 - 1, (5000, 2))
    index = lines.LineIndex.from_bytes(lines.LineIndex.build(h, np.arange(5000), np.full(5000, 7)).to_bytes())
    place = index.find(h)
    assert sorted(place) == list(range(5000))  # minimal and perfect
    assert (index.owner[place] == np.arange(5000)).all() and (index.count == 7).all()
    assert (index.find(h + 1) == -1).mean() > 0.999  # told by 16 bits
    assert (lines.LineIndex.build(h[:0], np.arange(0), np.arange(0)).find(h) == -1).all()


def test_counts_decide():
    """Of equal owners only those lines are foreign whose count says that another document holds them."""
    h = np.random.default_rng(2).integers(-(2**63), 2**63 - 1, (4000, 2))
    count = np.random.default_rng(3).integers(1, 4, 4000)
    index = lines.LineIndex.from_bytes(lines.LineIndex.build(h, np.arange(4000), count).to_bytes())
    assert len(index.owner) == (count > 1).sum() and len(index.count) == 4000
    assert (index.foreign(h, np.arange(4000)) == False).all()  # noqa: E712
    assert (index.foreign(h, np.full(4000, -5)) == (count > 1)).all()
    ones = lines.LineIndex(index.sizes, index.words, index.fingerprint, index.owner[:0], np.ones_like(index.count))
    assert not ones.foreign(h, np.full(4000, -5)).any()


def test_line_dedup_with_many_rows_of_no_id(spark):
    rows = [(None if i % 3 else i, f"a line that all rows hold\na line of its own, {i}\na line of some rows, {i % 7}") for i in range(300)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    for options in ({}, {"broadcast_bytes": 0, "probes_per_task": 50, "shard_keys": 20}):
        got = Counter((r["doc_id"], r["text"], r["n_lines"], r["n_dropped"]) for r in lines.dedup_lines(docs, **options).collect())
        assert got == plain_lines(rows)


BASE = {
    "assign": re.compile(r"""(?ai:password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)"""),
    "access": re.compile(r"AKIA[A-Z0-9]+"),
    "hex": re.compile(r"[0-9a-f]+"),
}


def plain_base(text):
    out = []
    for i, (kind, pattern) in enumerate(BASE.items()):
        for m in pattern.finditer(text):
            size = len(m[1]) if kind == "assign" else m.end() - m.start()
            if size >= {"assign": 6, "access": 20, "hex": 24}[kind]:
                out.append((m.start(), i, (kind, *m.span())))
    return [x for _, _, x in sorted(out)]


@given(st.text(alphabet="tokenTOKENpaswrdAKI09afxyz=: '\"/-é", max_size=120))
@settings(max_examples=300, deadline=None)
def test_secret_base_spans(text):
    assert secrets.base_spans(text) == plain_base(text)


def test_secret_scan(docs, none):
    got = {r["doc_id"]: r for r in secrets.scan_secrets(docs).collect()}
    assert (got[8]["n_assign"], got[8]["n_access"], got[8]["n_hex"]) == (1, 1, 1)
    assert got[2]["spans"] == "" and "entropy_hex:9:49" in got[8]["spans"]
    assert secrets.scan_secrets(none).count() == 0
    clean = {r["doc_id"]: r["text"] for r in secrets.redact_table(docs).collect()}
    assert "24be" not in clean[8] and "AKIA" not in clean[8] and clean[2] is None


def test_entropy_windows():
    def plain(run, width, bits):
        marked = np.zeros(len(run), bool)
        for i in range(len(run) - width + 1):
            p = np.array(list(Counter(run[i : i + width]).values())) / width
            if -(p * np.log2(p)).sum() >= bits - 1e-9:
                marked[i : i + width] = True
        edges = np.flatnonzero(np.diff(np.concatenate([[0], marked.astype(int), [0]])))
        return list(zip(edges[::2].tolist(), edges[1::2].tolist(), strict=True))

    rng = np.random.default_rng(2)
    for _ in range(200):
        run = "".join(rng.choice(list("0123456789abcdef"), rng.integers(5, 80), p=rng.dirichlet(np.full(16, 0.3))))
        assert secrets.windows(run, 12, 2.5) == plain(run, 12, 2.5)


def test_secret_allow_list():
    rules = secrets.EntropyRules()
    secret = "q8ZrT2vLx0Kp9WmYb4Nc7Hd1Sf"
    assert [s[0] for s in secrets.find_secrets(secret, rules)[1]] == ["entropy_base64"]
    for harmless in (f"https://example.org/{secret}", f"sha256: {secret}", "Donaudampfschifffahrtsgesellschaft", "123e4567-e89b-12d3-a456-426614174000", f"EXAMPLE{secret}"):
        assert secrets.find_secrets(harmless, rules)[1] == secrets.find_secrets(harmless, rules)[0]


def test_secret_allow_list_holds_back_no_more_than_it_names():
    rules = secrets.EntropyRules()
    secret = "q8ZrT2vLx0Kp9WmYb4Nc7Hd1Sf"

    def hidden(text):
        return secret not in secrets.redact(text, secrets.find_secrets(text, rules)[1])

    for text in (
        f"postgres://user:{secret}@db.host/name",
        f"https://{secret}@git.host/x",
        f"https://hooks.host/services/{secret}",
        f"https://api.host/v1/list?key={secret}",
        f"https://example.org/list?key={secret}",
        f"https://u:{secret}@example.org/",
        f"example/{secret}",
        f"dummy_{secret}",
        f"{'A' * 12}/{secret}",
        f"{secret}{'=' * 12}",
        f"https://api.host/{'part/' * 60}?key={secret}",
        f"https://api.host/{'part/' * 60}{secret}",
    ):
        assert hidden(text), text
    for text in ("https://host.org/2024/11/how-to-read-Long-Names-of-17-tables_and_more/index", f"https://example.org/{'part/' * 60}{secret}", "wJalrXUtnFEMI/K7MDENG/bPxRfiCYEXAMPLEKEY"):
        assert secrets.find_secrets(text, rules)[1] == [], text


def plain_print(text):
    words = (text or "").encode().lower().split()
    grams = [b" ".join(words[i : i + 3]) for i in range(len(words) - 2)] or ([b" ".join(words)] if words else [])
    h = [xxhash.xxh64_intdigest(g, 42) for g in grams]
    return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h)) if h else 0


@given(texts)
@settings(max_examples=200, deadline=None)
def test_fingerprint(text):
    assert simhash.fingerprint(text) == plain_print(text)


def components(n, links):
    label = list(range(n))
    changed = True
    while changed:
        changed = False
        for a, b in links:
            low = min(label[a], label[b])
            if label[a] != low or label[b] != low:
                label[a] = label[b] = low
                changed = True
    return label


def test_simhash_pairs_and_components(spark):
    rng = np.random.default_rng(3)
    centres = rng.integers(0, 2**63, 60, dtype=np.uint64)
    flips = [c ^ np.uint64(1 << int(b)) ^ np.uint64(1 << int(d)) for c in centres for b, d in rng.integers(0, 63, (12, 2))]
    fps = np.unique(np.concatenate([centres, np.array(flips, np.uint64), rng.integers(0, 2**63, 400, dtype=np.uint64)]))
    near = np.bitwise_count(fps[:, None] ^ fps[None]) <= 2
    want = components(len(fps), list(zip(*np.nonzero(near), strict=True)))
    from linkveil.llm.graph import connected_components

    df = spark.createDataFrame([(int(x),) for x in fps.view(np.int64)], "fp long")
    for options in ({}, {"sample": 64, "shard_size": 40}, {"sample": 128, "shard_size": 60, "block": 30}):
        found = {r["node"]: r["component"] for r in connected_components(simhash.near_edges(df, 2, **options)).collect()}
        groups = defaultdict(set)
        for i, x in enumerate(fps.view(np.int64).tolist()):
            groups[found.get(x, x)].add(i)
        plain = defaultdict(set)
        for i, c in enumerate(want):
            plain[c].add(i)
        assert sorted(map(sorted, groups.values())) == sorted(map(sorted, plain.values()))


def test_simhash_documents(spark, docs, none):
    rows = spark.read.parquet("/root/testdata/sf0.001/documents.parquet").select("doc_id", "text").collect()
    prints = np.array([plain_print(r["text"]) for r in rows], np.uint64)
    label = components(len(rows), list(zip(*np.nonzero(np.bitwise_count(prints[:, None] ^ prints[None]) <= 2), strict=True)))
    first = {c: min(rows[i]["doc_id"] for i in range(len(rows)) if label[i] == c) for c in set(label)}
    want = sorted((r["doc_id"], int(p), first[c]) for r, p, c in zip(rows, prints.view(np.int64), label, strict=True))
    got = simhash.near_duplicates(spark.read.parquet("/root/testdata/sf0.001/documents.parquet")).collect()
    assert sorted(map(tuple, got)) == want
    odd = simhash.near_duplicates(docs).collect()
    assert len(odd) == docs.count() and {r["component_id"] for r in odd if r["doc_id"] in (2, 4)} == {2}
    assert simhash.near_duplicates(none).count() == 0


@pytest.mark.parametrize(("name", "mode"), [("byte_bpe_50k.json", "byte"), ("word_bpe_49k.json", "word")])
def test_word_encoder(name, mode):
    from tokenizers import Tokenizer

    own, whole = tokens.WordEncoder(tokens.default_path(name), mode, memo=50), Tokenizer.from_file(tokens.default_path(name))

    @given(st.one_of(texts, st.text(max_size=60)))
    @settings(max_examples=400, deadline=None)
    def check(text):
        assert np.frombuffer(own.encode([text])[0], own.dtype).tolist() == whole.encode(text, add_special_tokens=False).ids

    check()
    for text in ("x <|endoftext|> y<|endoftext|>\nz", "a\0b c", "a " * 30000 + " b  c", "Straße, Ünïcode. naïve", "İ ſ K"):
        assert np.frombuffer(own.encode([text])[0], own.dtype).tolist() == whole.encode(text, add_special_tokens=False).ids


def test_signs_behind_letters_are_words():
    from tokenizers import Tokenizer

    path = tokens.default_path("byte_bpe_50k.json")
    own, whole, asked = tokens.WordEncoder(path, "byte"), Tokenizer.from_file(path), []
    ids = own._ids
    own._ids = lambda text: asked.append(text) or ids(text)
    signs = ["!", "?", ";", ":", ")", "...", "&&&", "%%%", "***", '."']
    words = [x + y for x in ("stone", "été", "Ber", "ßu") for y in ("a", "le", "ört", "ing", "o")]
    text = " ".join(word + sign for word in words for sign in signs)
    assert np.frombuffer(own.encode([text])[0], own.dtype).tolist() == whole.encode(text, add_special_tokens=False).ids
    assert set(asked) == set(signs)  # each word went to the model alone, and each run of signs through all steps once
    for text in ("a<|endoftext|>b.", "it isn't.'s x'll! y", "l'été:a", "x.\ty", "a!\u0338b e=\u0338", "a.\u0301 b(c)d[e]", "a.\n\nb!\n", "mail@a-b.org/~c_d#e"):
        assert np.frombuffer(own.encode([text])[0], own.dtype).tolist() == whole.encode(text, add_special_tokens=False).ids


def test_packing(spark, docs, none):
    staged = packing.encode_documents(docs)
    got = sorted(packing.cut(staged, 64).collect(), key=lambda r: (r["sequence_id"], r["offset"]))
    at = 0
    for r in got:  # gapless from 0
        assert r["sequence_id"] * 64 + r["offset"] == at and 0 < r["length"] <= 64 - r["offset"] and len(r["ids"]) == 4 * r["length"]
        at += r["length"]
    from tokenizers import Tokenizer

    whole = Tokenizer.from_file(tokens.default_path("byte_bpe_50k.json"))
    want = Counter((r["doc_id"], np.array(whole.encode(r["text"] or "", add_special_tokens=False).ids + [0], "<u4").tobytes()) for r in docs.collect())
    joined, held = Counter(), b""
    for r in got:
        held += r["ids"]
        if r["start"] + r["length"] == r["doc_tokens"]:
            joined[r["doc_id"], held] += 1
            held = b""
    assert joined == want
    rows = sorted(packing.sequences(staged, 64, pad_id=9).collect())
    stream = b"".join(r["ids"] for r in got)
    assert b"".join(r["ids"][: 4 * r["n_tokens"]] for r in rows) == stream and all(len(r["ids"]) == 256 for r in rows)
    assert packing.pack(none).count() == 0 and packing.sequences(packing.encode_documents(none)).count() == 0


def test_token_files(spark, docs, none, tmp_path):
    from tokenizers import Tokenizer

    whole = Tokenizer.from_file(tokens.default_path("word_bpe_49k.json"))
    rows = sorted(docs.collect(), key=lambda r: (-1 if r["doc_id"] is None else r["doc_id"], r["text"] or ""))
    want, start = [], 0
    for r in rows:
        ids = whole.encode(r["text"] or "", add_special_tokens=False).ids + [2]
        want.append((r["doc_id"], start, len(ids), zlib.crc32(np.array(ids, "<u4").tobytes())))
        start += len(ids)
    path = str(tmp_path / "ids")
    orcstore.write_tokens(docs, path)
    got = orcstore.with_crc(orcstore.read_tokens(spark, path)).collect()
    assert sorted(map(tuple, got), key=lambda r: r[1]) == want
    one = orcstore.read_tokens(spark, path, [6])
    assert [r["doc_id"] for r in one.collect()] == [6]
    assert "PushedFilters: [In(doc_id" in one._jdf.queryExecution().toString() or "PushedFilters: [IsNotNull(doc_id" in one._jdf.queryExecution().toString()
    assert orcstore.store(none).count() == 0


def test_pieces_equal_the_library(spark, docs, none):
    import sentencepiece

    path = tokens.default_path("piece_bpe_32k.model")
    whole, table = sentencepiece.SentencePieceProcessor(model_file=path), pieces.PieceTable.load(path)
    own, back = pieces.PieceEncoder(table, memo=50, chunk=40), pieces.PieceDecoder(table)

    @given(st.one_of(texts, st.text(max_size=40)))
    @settings(max_examples=200, deadline=None)
    def check(text):
        ids = np.frombuffer(own.encode([text])[0], own.dtype)
        assert ids.tolist() == whole.encode(text)
        assert back.decode(ids) == text.replace(pieces.META, " ")

    check()
    for text in (" " * 41, "a" * 300, "<0x0A><s>", "the" * 500, "日本語 テキスト", "x" * 1200 + " y"):
        assert np.frombuffer(own.encode([text])[0], own.dtype).tolist() == whole.encode(text)
    got = pieces.decode_pieces(pieces.encode_pieces(docs)).collect()
    assert Counter((r["doc_id"], r["text"]) for r in got) == Counter((r["doc_id"], r["text"] or "") for r in docs.collect())
    assert pieces.encode_pieces(none).count() == 0


def test_pieces_unigram_best_path():
    names = ["<unk>", "a", "b", "c", "ab", "bc", "abc", pieces.META, pieces.META + "a"]
    scores = [0.0, -3.0, -3.5, -3.2, -4.0, -4.5, -9.0, -2.0, -6.0]
    table = pieces.PieceTable(names, scores, pieces.UNIGRAM, {}, 0, True, None, frozenset([0]))
    own = pieces.PieceEncoder(table)

    def best(text):
        if not text:
            return (0.0, [])
        options = [(scores[i] + best(text[len(p) :])[0], [i, *best(text[len(p) :])[1]]) for i, p in enumerate(names) if i and text.startswith(p)]
        return max(options, key=lambda x: x[0])

    for text in ("abc", "ab cab", "bcab", "cccab a"):
        got = np.frombuffer(own.encode([text])[0], own.dtype).tolist()
        assert sum(scores[i] for i in got) == pytest.approx(best(table.normalised(text))[0])
        assert "".join(names[i] for i in got) == table.normalised(text)


def test_suffix_array_finds_every_piece():
    path = tokens.default_path("piece_bpe_32k.model")
    own = pieces.PieceEncoder(pieces.PieceTable.load(path))
    words = ["▁the", "thering", "▁▁▁▁▁▁▁▁▁▁▁▁▁▁▁▁x", "éàü", "0123"]
    position, length, piece = own.edges(words)
    text = "\0".join(words) + "\0"
    want = sorted((i, n, own.places[text[i : i + n]]) for i in range(len(text)) for n in range(1, 17) if text[i : i + n] in own.places)
    assert list(zip(position.tolist(), length.tolist(), piece.tolist(), strict=True)) == want


def test_all_words_are_relaxed_by_edges_of_the_suffix_array():
    """Long words, words with the separator, words with byte pieces and unigram words need no dictionary of pieces."""
    import sentencepiece

    path = tokens.default_path("piece_bpe_32k.model")
    whole, own = sentencepiece.SentencePieceProcessor(model_file=path), pieces.PieceEncoder(pieces.PieceTable.load(path))
    own.places = {}
    texts_ = ["the" * 500 + " and more", "x" * 1200 + " y", "\U0001f9ffthe word", "the words"]
    for text, raw in zip(texts_, own.encode(texts_), strict=True):
        assert np.frombuffer(raw, own.dtype).tolist() == whole.encode(text)
    parts = [np.frombuffer(x, own.dtype).tolist() for x in own.encode(["a\0the words"])]
    assert pieces.PieceDecoder(own.table).decode(np.array(parts[0], own.dtype)) == "a\0the words" and len(parts[0]) < 8
    names = ["<unk>", "a", "b", "ab", "b\0a", pieces.META]
    one = pieces.PieceEncoder(pieces.PieceTable(names, [0.0, -3.0, -3.0, -4.0, -5.0, -2.0], pieces.UNIGRAM, {}, 0, True, None, frozenset([0])))
    one.places = {}
    assert [np.frombuffer(x, one.dtype).tolist() for x in one.encode(["ab ab", "b a"])] == [[5, 3, 5, 3], [5, 2, 5, 1]]


def test_token_files_of_one_id(spark):
    """Most rows share a doc_id: they spread over partitions, and offsets still follow the order of the files."""
    rows = [(7 if i % 4 else i, f"text number {i} with some words") for i in range(400)] + [(None, f"no id {i}") for i in range(100)]
    docs = spark.createDataFrame(rows, "doc_id long, text string").repartition(3)
    path = orcstore.new_path(spark, "one_id")
    spark.conf.set("spark.sql.adaptive.coalescePartitions.enabled", "false")  # small partitions stay apart
    try:
        orcstore.write_tokens(docs, path)
    finally:
        spark.conf.unset("spark.sql.adaptive.coalescePartitions.enabled")
    got = orcstore.read_tokens(spark, path).orderBy("start").collect()
    at = 0
    for r in got:
        assert r["start"] == at and len(r["ids"]) == r["n_tokens"]
        at += r["n_tokens"]
    ids = [-1 if r["doc_id"] is None else r["doc_id"] for r in got]
    assert ids == sorted(ids) and Counter(ids) == Counter(-1 if i is None else i for i, _ in rows)
    assert spark.read.orc(path).where("doc_id = 7").select("part").distinct().count() > 1


def test_token_files_hold_the_metadata(spark, docs):
    """Stripes, row indexes, Bloom filters on doc_id and run-length encoding, read from a file by the format's own reader."""
    import glob

    from pyarrow import orc

    many = spark.range(12_000).selectExpr("id as doc_id", "concat('word ', id, ' ', repeat('more words ', 40)) as text").coalesce(1)
    path = orcstore.new_path(spark, "metadata")
    orcstore.write_tokens(many, path, stripe_bytes=256 << 10, index_stride=1000)
    files = sorted(glob.glob(path.removeprefix("file:") + "/*.orc"), key=lambda f: orc.ORCFile(f).nrows)
    own = orc.ORCFile(files[-1])
    assert own.row_index_stride == 1000 and own.nstripes >= 1 and own.compression == "ZSTD"
    jvm = spark.sparkContext._jvm
    reader = jvm.org.apache.orc.OrcFile.createReader(jvm.org.apache.hadoop.fs.Path(files[-1]), jvm.org.apache.orc.OrcFile.readerOptions(spark.sparkContext._jsc.hadoopConfiguration()))
    names = list(reader.getSchema().getFieldNames())
    column = 1 + names.index("doc_id")
    kinds = {}
    for stripe in reader.getStripes():
        rows = reader.rows()
        footer = rows.readStripeFooter(stripe)
        for i in range(footer.getStreamsCount()):
            stream = footer.getStreams(i)
            kinds.setdefault(stream.getColumn(), set()).add(str(stream.getKind()))
        kinds.setdefault("encoding", set()).add(str(footer.getColumns(column).getKind()))
        rows.close()
    assert {"ROW_INDEX", "BLOOM_FILTER_UTF8"} <= kinds[column] and kinds["encoding"] == {"DIRECT_V2"}
    assert "BLOOM_FILTER_UTF8" not in kinds[1 + names.index("n_tokens")]
    found = orcstore.read_tokens(spark, path, [5, 11_999]).select("doc_id").collect()
    assert sorted(r["doc_id"] for r in found) == [5, 11_999]
    plan = orcstore.read_tokens(spark, path, [5])._jdf.queryExecution().executedPlan().toString()
    assert "PushedFilters: [In(doc_id, [5])" in plan or "PushedFilters: [IsNotNull(doc_id), EqualTo(doc_id,5)" in plan


def plain_counts(text):
    words = re.findall(r"[^\x20\x09-\x0D]+", text or "")
    grams = [tuple(words[i : i + 3]) for i in range(len(words) - 2)]
    seen = Counter(grams)
    hit = {i + k for i, g in enumerate(grams) if seen[g] > 1 for k in range(3)}
    own = [x for x in (text or "").split("\n") if re.search(r"[^\x20\x09-\x0D]", x)]
    return len(words), sum(map(len, words)), sum(c in "#*$%&|<>" for c in text or ""), len(own) - len(set(own)), len(hit)


@given(st.one_of(texts, st.text(max_size=50)))
@settings(max_examples=200, deadline=None)
def test_quality_counts(text):
    assert quality.counts(text)[:5] == plain_counts(text)


def test_chi_square():
    assert quality.chi2_quantile(0.95, 1) == pytest.approx(3.841459, abs=1e-4)
    assert quality.chi2_quantile(0.975, 6) == pytest.approx(14.449375, abs=1e-4)


def test_quality_judge(spark, docs, none):
    got = {r["doc_id"]: r for r in quality.judge(docs).collect()}
    assert got[2]["base_failed"] and not got[2]["kept"] and got[2]["distance"] is None
    assert quality.judge(docs).count() == docs.count() and quality.judge(none).count() == 0


def test_quality_rejects_outliers_only(spark):
    """Planted outliers go, the clean bulk stays, and the estimate isn't moved by a quarter of junk."""
    rng = np.random.default_rng(5)
    vocabulary = ["".join(rng.choice(list("abcdefgh"), rng.integers(2, 9))) for _ in range(3000)]
    rows = [(i, " ".join(rng.choice(vocabulary, 200)) + ".", "en", "a") for i in range(300)]
    rows += [(i, " ".join(w + "###$$$" for w in rng.choice(vocabulary, 200)), "en", "a") for i in range(300, 380)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string")
    kept = {r["doc_id"] for r in quality.judge(docs).where("kept").collect()}
    assert len(kept & set(range(300))) >= 297 and not kept & set(range(300, 380))


def clean_rows(n, lang="en", source="a", first=0):
    rng = np.random.default_rng(5)
    vocabulary = ["".join(rng.choice(list("abcdefgh"), rng.integers(2, 9))) for _ in range(3000)]
    return [(first + i, "\n".join(" ".join(rng.choice(vocabulary, 10)) for _ in range(20)), lang, source) for i in range(n)]


def test_quality_one_statistic_rejects_alone(spark):
    """Lists with a pipe after every second word, digits, capitals, and lines that are nearly all repeats."""
    rng = np.random.default_rng(7)
    words = clean_rows(1)[0][1].split()
    odd = [
        " | ".join(" ".join(words[i : i + 2]) for i in range(0, 200, 2)),
        " ".join(w if i % 2 else "0123456789"[: len(w)] for i, w in enumerate(words)),
        " ".join(w if i % 2 else w.upper() for i, w in enumerate(words)),
        "\n".join(rng.choice(words[:20], 300)),
        "\n".join(" ".join(words[i : i + 10]) for i in range(0, 110, 10)) + "\n" + "\n".join(" ".join(words[i : i + 10]) for i in range(150, 190, 10)) + "\n" + "\n".join(" ".join(words[i : i + 10]) for i in range(150, 190, 10)),
    ]
    docs = spark.createDataFrame(clean_rows(300) + [(1000 + i, t, "en", "a") for i, t in enumerate(odd)], "doc_id long, text string, lang string, source string")
    found = {r["doc_id"]: r for r in quality.judge(docs).collect()}
    assert sum(found[i]["kept"] for i in range(300)) >= 297
    for i in range(1000, 1000 + len(odd)):
        assert not found[i]["base_failed"] and not found[i]["kept"], (i, found[i])


def test_quality_small_groups_are_not_judged_by_themselves(spark):
    """One junk row of its own language, a null one, and a small junk source of a large language; the verdict of the clean ones stays."""
    words = clean_rows(1)[0][1].split()
    junk = " ".join(w + "###$$$" for w in words)
    rows = clean_rows(300) + [(1000, junk, "xx", "a"), (1001, junk, None, "a")] + [(1100 + i, junk, "en", "small") for i in range(60)] + [(2000, clean_rows(2)[1][1], "yy", "b")]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string")
    found = {r["doc_id"]: r for r in quality.judge(docs).collect()}
    assert len(found) == len(rows) and not any(found[i]["kept"] for i in [1000, 1001, *range(1100, 1160)])
    assert found[2000]["kept"] and sum(found[i]["kept"] for i in range(300)) >= 297
    assert found[1000]["distance"] == pytest.approx(found[1001]["distance"])


def test_robust_estimate_against_plain(spark):
    """Concentration steps on one pool end near the mean and covariance of the rows that weren't planted."""
    rng = np.random.default_rng(6)
    cov = np.full((quality.D, quality.D), 0.1) + 0.2 * np.eye(quality.D)
    x = rng.multivariate_normal(np.arange(quality.D), cov, 1500)
    x[:200] = rng.normal(9, 0.1, (200, quality.D))
    rows = spark.createDataFrame([("p", *map(float, r), *[1e-6] * quality.D) for r in x], "pool string, " + ", ".join(f"{c} double" for c in quality.XS + quality.VS))
    got = quality.robust_estimates(rows, 1, 0.75, 4).first()
    assert np.allclose(got["mean"], x[200:].mean(0), atol=0.05)
    assert np.allclose(np.array(got["cov"]).reshape(cov.shape), np.cov(x[200:].T), atol=0.06)


def plain_estimate(x, v, support=0.75, steps=3):
    """One pool in numpy: four starts, concentration steps, the least determinant, one reweighting."""
    n, d = x.shape
    bin_of = lambda a: np.floor(a / quality.WIDTH)
    nth = lambda b, share: np.sort(b, axis=0)[int(np.ceil(share * n)) - 1]
    least = v.mean(0)
    centre = (nth(bin_of(x), 0.5) + 0.5) * quality.WIDTH
    mad = (nth(bin_of(abs(x - centre)), 0.5) + 0.5) * quality.WIDTH
    sd = np.sqrt(np.maximum((1.4826 * mad) ** 2, least))

    def regular(cov, m):
        out = cov * m / (m + d)
        out[range(d), range(d)] = np.maximum(np.diag(cov), least)
        return out

    def distance(mean, cov):
        return np.array([o @ np.linalg.solve(cov, o) for o in x - mean])

    z = (x - centre) / sd
    norm = np.sqrt((z**2).sum(1))
    half = z[bin_of(np.log1p(norm)) <= nth(bin_of(np.log1p(norm)), 0.5)]
    sign = z / np.maximum(norm, 1e-12)[:, None]
    shapes = [(np.eye(d), n, 0), (np.cov(np.tanh(z).T, bias=True), n, 0), (d * sign.T @ sign / n, n, 0), (np.cov(half.T, bias=True), len(half), half.mean(0))]
    q = quality.chi2_quantile(support, d)
    now = [(0.0, centre + sd * off, regular(shape * np.outer(sd, sd), m)) for shape, m, off in shapes]
    for step in range(steps):
        found = []
        for _, mean, cov in now:
            b = bin_of(np.log1p(distance(mean, cov)))
            near = x[b <= nth(b, support)]
            cov = regular(np.cov(near.T, bias=True) * support / quality.chi2_cdf(q, d + 2), len(near))
            found.append((np.linalg.slogdet(cov)[1], near.mean(0), cov))
        now = sorted(found, key=lambda f: f[0])[: 1 if step == steps - 1 else 2]
    _, mean, cov = now[0]
    last = quality.chi2_quantile(0.975, d)
    near = x[distance(mean, cov) <= last]
    return near.mean(0), regular(np.cov(near.T, bias=True) * 0.975 / quality.chi2_cdf(last, d + 2), len(near)), len(near)


def plain_distances(rows, diagonal=False):
    """doc_id to squared distance, for rows (doc_id, text, lang, source) that pass the fixed rules."""
    stats = [(i, quality.counts(t), lang, source) for i, t, lang, source in rows]
    stats = [s for s in stats if s[1][0] >= 50 and 2 * s[1][4] <= s[1][0]]
    both = np.array([quality.features(s[1]) for s in stats])
    x, v = both[:, : quality.D], both[:, quality.D :]
    pools = {}
    for at, s in enumerate(stats):
        for pool in ((), s[2:3], s[2:]):
            pools.setdefault(pool, []).append(at)
    fits = {}
    for pool in sorted(pools, key=len):
        mean, cov, n = plain_estimate(x[pools[pool]], v[pools[pool]])
        if pool:
            up, w = fits[pool[:-1]], n / (n + 200)
            mean, cov = w * mean + (1 - w) * up[0], w * cov + (1 - w) * up[1]
        fits[pool] = mean, cov
    out = {}
    for at, s in enumerate(stats):
        mean, cov = fits[s[2:]]
        own = np.diag(np.diag(cov)) if diagonal else cov.copy()
        own[range(quality.D), range(quality.D)] = np.maximum(np.diag(cov), v[at])
        out[s[0]] = (x[at] - mean) @ np.linalg.solve(own, x[at] - mean)
    return out


LIMIT = quality.chi2_quantile(0.999, quality.D)


def test_quality_against_plain(spark, sf):
    """The verdict of every given document, and of planted ones, against the whole method in numpy."""
    words = clean_rows(1)[0][1].split()
    docs = spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text", "lang", "source")
    odd = [(9000, " ".join(w + "###$$$" for w in words), "xx", "a"), (9001, None, None, None), (9002, " | ".join(words), "en", "src1"), (9003, " ".join(words), None, None), (9004, " ".join(words[:49]), "en", "src1")]
    docs = docs.unionByName(spark.createDataFrame(odd, docs.schema))
    got = {r["doc_id"]: r for r in quality.judge(docs).collect()}
    want = plain_distances([tuple(r) for r in docs.collect()])
    assert len(got) == docs.count()
    for i, r in got.items():
        assert r["base_failed"] == (i not in want)
        if i in want:
            assert r["distance"] == pytest.approx(want[i], rel=1e-6, abs=1e-9) and r["kept"] == (want[i] <= LIMIT)
        else:
            assert r["distance"] is None and not r["kept"]


def test_quality_covariance_decides(spark):
    """Capitals and marks rise and fall together: many capitals with few marks is odd, though each alone is common."""
    rng = np.random.default_rng(8)
    words = clean_rows(1)[0][1].split()

    def text(capitals, marks):
        return " ".join((w.upper() if rng.random() < capitals else w) + ("." if rng.random() < marks else "") for w in rng.choice(words, 400))

    rows = [(i, text(a, a), "en", "a") for i, a in enumerate(rng.uniform(0.1, 0.6, 400))] + [(1000, text(0.55, 0.15), "en", "a"), (1001, text(0.5, 0.5), "en", "a")]
    got = {r["doc_id"]: r for r in quality.judge(spark.createDataFrame(rows, "doc_id long, text string, lang string, source string")).collect()}
    assert not got[1000]["kept"] and got[1001]["kept"]
    assert plain_distances(rows, diagonal=True)[1000] < LIMIT < plain_distances(rows)[1000]


def test_quality_start_of_least_determinant(spark):
    """A tight crowd of a fifth of the rows pulls some starts; the chosen one ends with the least determinant of all."""
    rng = np.random.default_rng(9)
    x = np.concatenate([rng.normal(0, 1, (600, quality.D)), rng.normal(4, 0.5, (150, quality.D))])
    names = ", ".join(f"{c} double" for c in quality.XS + quality.VS)
    rows = spark.createDataFrame([("p", *map(float, r), *[1e-6] * quality.D) for r in x], "pool string, " + names)
    got = quality.robust_estimates(rows, 1, 0.75, 3).first()
    mean, cov, _ = plain_estimate(x, np.full(x.shape, 1e-6))
    assert np.allclose(got["mean"], mean, atol=1e-6) and np.allclose(np.array(got["cov"]).reshape(cov.shape), cov, atol=1e-6)
    assert np.linalg.norm(mean) < 0.3


def test_language_held_out(spark):
    rows = langid.document_rows(spark.read.parquet("/root/testdata/sf0.01/documents.parquet"))
    train, held = rows.where("key % 2 = 0"), rows.where("key % 2 = 1")
    model = langid.fit(train.withColumnRenamed("declared", "label"))
    blind = held.withColumnRenamed("declared", "truth").selectExpr("key", "host", "suffix", "cast(null as string) as declared", "text", "truth")
    found = langid.identify(blind, model).join(blind.select("key", "truth"), "key")
    right, total = found.selectExpr("count_if(lang = truth)", "count(*)").first()
    assert right / total > 0.97


def plain_language(train, rows, trust=0.9, host_weight=20.0, suffix_weight=50.0):
    """The whole operator in plain loops: trigram models, declared language, smoothed host priors; rows are (key, host, suffix, declared, text)."""

    def grams(text):
        letters = bytes(b if b >= 128 or chr(b).isalpha() else 32 for b in (text or "").lower().encode())
        plain = b" ".join(letters.split())
        return [((int.from_bytes(plain_[i : i + 3], "big") * 2654435761) % 2**32) >> 17 for plain_ in [b" " + plain + b" "] for i in range(len(plain_) - 2)] if plain else []

    names = sorted({label for label, _ in train if label})
    counts = {x: Counter(g for label, text in train if label == x for g in grams(text)) for x in names}
    size = {x: sum(counts[x].values()) + 0.5 * (1 << 15) for x in names}
    evidence = []
    for _, _, _, declared, text in rows:
        found = Counter(grams(text))
        ll = np.array([sum(n * np.float32(np.log((counts[x][g] + 0.5) / size[x])) for g, n in found.items()) for x in names], float)
        ll = (ll - ll.max()) / 3
        said = [1.0 if declared not in names else trust if declared == x else (1 - trust) / (len(names) - 1) for x in names]
        evidence.append(ll + np.log(said))
    soft = [np.exp(e - e.max()) / np.exp(e - e.max()).sum() for e in evidence]
    host = [(s or "", h or "") for _, h, s, _, _ in rows]
    total = sum(soft)
    share = (total + 1) / (total.sum() + len(names))
    out = []
    for i, e in enumerate(evidence):
        u = sum(r for r, h in zip(soft, host, strict=True) if h[0] == host[i][0])
        q = (u + suffix_weight * share) / (u.sum() + suffix_weight)
        own = sum(r for r, h in zip(soft, host, strict=True) if h == host[i])
        prior = (np.maximum(0, own - soft[i]) + host_weight * q) / (max(0, own.sum() - 1) + host_weight)
        post = np.exp(e - e.max()) * prior
        post /= post.sum()
        out.append((rows[i][0], names[post.argmax()], post.max(), bool(grams(rows[i][4])) and post.max() >= 0.5))
    return out


def test_documents_against_plain(spark, sf):
    """op1 on every given document, with some of no text, no language and a wrong one."""
    docs = spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text", "lang", "source")
    odd = [(9000, None, "en", "src1"), (9001, "12 34", None, None), (9002, "", "fr", "src1"), (9003, "der die das und", "en", "src2"), (9003, "der die das und", "en", "src2")]
    docs = docs.unionByName(spark.createDataFrame(odd, docs.schema))
    rows = [tuple(r) for r in docs.collect()]
    want = plain_language([(r[2], r[1]) for r in rows], [(r[0], r[3], None, r[2], r[1]) for r in rows])
    got = langid.identify_documents(docs).collect()
    close = lambda xs: Counter((k, lang, round(p, 4), kept) for k, lang, p, kept in xs)
    assert close((r["key"], r["lang"], r["confidence"], r["kept"]) for r in got) == close(want)


def test_pages_against_plain(spark, sf):
    """pages_language_id, addresses and markup read by other means."""
    from urllib.parse import urlparse

    docs = spark.read.parquet(f"{sf}/documents.parquet").select("lang", "text").collect()
    pages = spark.read.parquet(f"{sf}/pages.parquet").select("page_id", "url", "html")
    odd = [(7000, None, None), (7001, "HTTPS://Blog.Example.DE:8080/x", "<html LANG='de-AT'><p>und der die</p>"), (7002, "x", ""), (7003, "http://a.b/fr/1", "<script>the</script>le la les")]
    pages = pages.unionByName(spark.createDataFrame(odd, pages.schema))
    rows = []
    for i, url, html in pages.collect():
        at = urlparse((url or "").lower())
        top = (at.hostname or "").rsplit(".", 1)
        path = re.match(r"/([a-z]{2})(?:[/-]|$)", at.path)
        suffix = "/".join([top[1] if len(top) == 2 and top[1].isalpha() and len(top[1]) > 1 else "", path[1] if path and at.hostname else ""]) if url is not None else ""
        said = re.search(r"""(?i)<html[^>]*\slang=["']?([a-z]+)""", html or "")
        text = re.sub(r"(?is)<(script|style)[ >].*?</\1>|<!--.*?-->|<[^>]*>", " ", html) if html is not None else None
        host = at.hostname or (re.match(r"[^/?#:]+", (url or "").lower()) or [""])[0]
        rows.append((i, host, suffix, said[1].lower() if said else None, text))
    labelled = langid.document_rows(spark.read.parquet(f"{sf}/documents.parquet")).withColumnRenamed("declared", "label")
    got = langid.identify(langid.page_rows(pages), langid.fit(labelled)).collect()
    want = plain_language([(r["lang"], r["text"]) for r in docs], rows)
    close = lambda xs: Counter((k, lang, round(p, 4), kept) for k, lang, p, kept in xs)
    assert close((r["key"], r["lang"], r["confidence"], r["kept"]) for r in got) == close(want)


def test_many_and_dirty_languages(spark):
    """The plan doesn't grow with the languages, and labels beyond the bound say nothing."""
    rows = [(i, f"word{i % 60} of language {i % 60} " * 5, f"l{i % 60:02d}", "h") for i in range(600)] + [(1000 + i, "word0 of language 0", f"dirt {i}", "h") for i in range(50)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string")
    labelled = langid.document_rows(docs).withColumnRenamed("declared", "label")
    model = langid.fit(labelled, max_languages=60)
    assert len(model.languages) == 60 and "l59" in model.languages
    found = langid.identify(langid.document_rows(docs), model)
    assert found.count() == 650 and set(r["lang"] for r in found.select("lang").distinct().collect()) <= set(model.languages)


def test_long_text_of_many_languages_takes_little_memory():
    import tracemalloc

    rng = np.random.default_rng(2)
    logp = rng.normal(size=(langid.BUCKETS, 256)).astype(np.float32)
    code = rng.integers(0, langid.BUCKETS, 300_000)
    tracemalloc.start()
    got = langid.log_likelihood(code, logp)
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert peak < 16 << 20  # all rows of the model that 2^18 trigrams take are 256 MB
    assert np.allclose(got, np.bincount(code, minlength=langid.BUCKETS) @ logp.astype(float))
    assert not langid.log_likelihood(code[:0], logp).any() and langid.log_likelihood(code, logp[:, :0]).shape == (0,)


def test_language_reads_few_texts_at_a_time(spark, tmp_path):
    """By the metrics of every plan that hands texts to Python, over files; the session's number of rows holds again after."""
    name = "spark.sql.parquet.columnarReaderBatchSize"
    rows = [(i, f"the text of number {i} " * 20, "en" if i % 2 else "de", "h") for i in range(1000)]
    spark.createDataFrame(rows, "doc_id long, text string, lang string, source string").coalesce(1).write.parquet(f"{tmp_path}/docs")
    bus, store = spark.sparkContext._jsc.sc().listenerBus(), spark._jsparkSession.sharedState().statusStore()
    listed = lambda xs: [xs.apply(i) for i in range(xs.size())]
    bus.waitUntilEmpty(30_000)
    old = {e.executionId() for e in listed(store.executionsList())}
    try:
        spark.conf.set(name, "4096")
        assert langid.identify_documents(spark.read.parquet(f"{tmp_path}/docs")).count() == 1000
        assert spark.conf.get(name) == "4096"
        spark.conf.set(name, "100")  # a smaller number stays
        assert langid.identify_documents(spark.read.parquet(f"{tmp_path}/docs")).count() == 1000
        assert spark.conf.get(name) == "100"
    finally:
        spark.conf.unset(name)
    bus.waitUntilEmpty(30_000)
    batches = []
    for e in listed(store.executionsList()):
        if e.executionId() not in old and "MapInArrow" in e.physicalPlanDescription():
            values = store.executionMetrics(e.executionId())
            for node in listed(store.planGraph(e.executionId()).allNodes()):
                if node.name() == "ColumnarToRow":
                    batches += [values.apply(m.accumulatorId()) for m in listed(node.metrics()) if m.name() == "number of input batches"]
    assert batches == ["4", "4", "10", "10"]  # fit and evidence, twice


def test_language_evidence_is_dealt_to_few_files(spark, tmp_path, monkeypatch):
    """One file a task of the evidence took two processes a file where Hadoop has no native library."""
    rows = [(i % 900 or None, f"the text of number {i} " * 20, "en" if i % 2 else "de", "h") for i in range(1000)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string").repartition(8)
    staged, stage = {}, langid.stage
    monkeypatch.setattr(langid, "stage", lambda df, name: staged.setdefault(name, stage(df, name)))
    got = langid.identify_documents(docs).select("key").collect()
    assert len(staged["text_evidence"].inputFiles()) == 1
    assert Counter(r[0] for r in got) == Counter(r[0] for r in rows)


def test_language_evidence_is_fused(spark):
    model = langid.fit(langid.document_rows(spark.read.parquet("/root/testdata/sf0.001/documents.parquet")).withColumnRenamed("declared", "label"))
    rows = [(i, "h.de", "de", "de", "heit") for i in range(40)] + [(100, "h.de", "de", None, "12 34"), (101, "h.de", "de", "fr", ""), (102, None, None, None, None), (103, "x.org", "org", "fr", "")]
    df = spark.createDataFrame(rows, "key long, host string, suffix string, declared string, text string")
    got = {r["key"]: r for r in langid.identify(df, model).collect()}
    assert got[100]["lang"] == "de" and not got[100]["kept"]  # the host decides, but nothing was read
    assert got[103]["lang"] == "fr" and got[0]["lang"] == "de" and got[0]["kept"]
    assert len(got) == len(rows)


def test_language_edge_cases(docs, none):
    got = langid.identify_documents(docs)
    assert got.count() == docs.count()
    assert {r["kept"] for r in got.where("key in (2, 4)").collect()} == {False}
    assert langid.identify_documents(none).count() == 0


def test_host_prior_against_plain(spark):
    """Grouped shares, smoothed level by level, with the row's own share taken out."""
    ev = [("a.de", "de", [0.0, -2.0]), ("a.de", "de", [0.0, -3.0]), ("b.de", "de", [-1.0, 0.0]), ("c.fr", "fr", [-4.0, 0.0])]
    rows = [(i, h, s, None, 5, ll) for i, (h, s, ll) in enumerate(ev)]
    df = spark.createDataFrame(rows, "key long, host string, suffix string, declared string, grams long, ll array<double>")
    got = {r["key"]: r for r in langid.fuse(df, ("de", "fr"), host_weight=2.0, suffix_weight=3.0).collect()}
    r = np.exp(np.array([x[2] for x in ev]))
    r /= r.sum(1, keepdims=True)
    share = (r.sum(0) + 1) / (r.sum() + 2)
    for i, (h, s, ll) in enumerate(ev):
        u = r[[j for j, x in enumerate(ev) if x[1] == s]].sum(0)
        q = (u + 3 * share) / (u.sum() + 3)
        own = r[[j for j, x in enumerate(ev) if x[0] == h]].sum(0)
        prior = (np.maximum(0, own - r[i]) + 2 * q) / (own.sum() - 1 + 2)
        post = np.exp(ll) * prior
        post /= post.sum()
        assert got[i]["lang"] == ("de", "fr")[post.argmax()] and got[i]["confidence"] == pytest.approx(post.max(), abs=1e-9)


