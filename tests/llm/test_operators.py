"""Each operator against a brute-force version, on texts with nulls, empty and long ones, copies, ties and odd characters."""

import hashlib
import random
import re
import zlib
from collections import Counter, defaultdict
from html.parser import HTMLParser

import numpy as np
from linkforge import _tokenizer_assets
import pyarrow as pa
import pytest

from linkforge.llm import bpe, chat, decontaminate, html_extract, line_dedup, ngram_join, pieces, quality, substring_dedup, textvec, token_counts, token_store
from linkforge.llm import queries as llm_queries
from linkforge.session import shared_path

RANKS, PATTERN = _tokenizer_assets.path("byte_bpe_50k.tiktoken"), _tokenizer_assets.PATTERN
WORDS = re.compile(r"[^\x20\x09-\x0D]+")
LOWER = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def corpus():
    rnd = random.Random(4)
    vocabulary = [f"{a}{b}" for a in ("lo", "ra", "mi", "té", "zu", "Ka", "n'", "中") for b in ("n", "st", "re", "ß", "x1", "m,", "t.")]
    prose = lambda n: " ".join(rnd.choice(vocabulary) for _ in range(n))
    base, line = prose(120), "This line is shared by a good many of the documents here"
    rows = [(0, None), (1, ""), (2, " \n\t "), (3, "one"), (4, "one two"), (5, "One  TWO"), (6, "A b c\n\nd"), (7, "x " * 300)]
    rows += [(10 + k, base) for k in range(12)]  # exact copies
    for k in range(12):  # near copies
        w = base.split(" ")
        w[rnd.randrange(120)] = f"edit{k}"
        rows.append((30 + k, " ".join(w)))
    rows += [(50 + k, f"{prose(30)}\n  {line} \n{prose(9)}\n{line.upper()}") for k in range(7)]
    rows += [(70 + k, prose(rnd.randint(5, 200)) + "\n" + " ".join(base.split(" ")[20:80]) + "\n" + prose(20)) for k in range(3)]
    rows += [(90, prose(6000)), (91, "don't  we'LL 's 'sfoo\u00a0x'd\r\n\n  'rex\u3000\u2003 12³Ⅷ!!\n"), (92, "\n" * 50), (93, "<|endoftext|> a\x00b\x1c")]
    return rows


ROWS = corpus()
SCHEMA = "doc_id long, text string, h string, n int, kind string, rep long"


def frame(spark, rows=ROWS, parts=3):
    """With extra columns whose names the operators use inside."""
    return spark.createDataFrame([(i, t, "h", 1, "k", 5) for i, t in rows], SCHEMA).repartition(parts)


def empty(spark):
    return spark.createDataFrame([], SCHEMA)


def words(t):
    return WORDS.findall((t or "").translate(LOWER))


# n-gram join


def components(rows, n, percent):
    sets = {}
    for i, t in rows:
        w = words(t)
        sets[i] = frozenset(tuple(w[k : k + n]) for k in range(len(w) - n + 1)) if len(w) >= n else frozenset([tuple(w)]) if w else frozenset()
    root = {i: i for i in sets}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    ids = sorted(sets)
    for a in ids:
        for b in ids:
            both = len(sets[a] & sets[b])
            if a < b and both and 100 * both >= percent * len(sets[a] | sets[b]):
                x, y = find(a), find(b)
                root[max(x, y)] = min(x, y)
    return {i: (len(sets[i]), find(i)) for i in ids}


@pytest.mark.parametrize(("n", "percent", "docs"), [(3, 90, 256), (5, 80, 4)])
def test_ngram_join(spark, monkeypatch, n, percent, docs):
    monkeypatch.setattr(ngram_join, "BLOCK_DOCS", docs)  # 4: neighbourhoods are cut into many tiles
    got = {r[0]: (r[1], r[2]) for r in ngram_join.jaccard_components(frame(spark), n, percent).collect()}
    assert got == components(ROWS, n, percent)


def test_ngram_join_odd_tables(spark):
    assert ngram_join.jaccard_components(empty(spark)).count() == 0
    rows = [(None, "a b c d"), (1, "a b c d"), (1, "a b c d"), (2, "A B c d")]
    got = sorted((tuple(r) for r in ngram_join.jaccard_components(frame(spark, rows, 1)).collect()), key=repr)
    assert got == [(1, 2, 1), (1, 2, 1), (2, 2, 1), (None, 2, None)]


def test_ngram_join_rows_of_one_id(spark):
    x, y = "a b c d e f g h i j k l", "m n o p q r s t u v w x"
    rows = [(5, x), (5, y), (7, x), (2, y), (9, "z z z z"), (9, None), (11, "z z z z")]
    got = sorted(tuple(r) for r in ngram_join.jaccard_components(frame(spark, rows)).collect())
    assert got == [(2, 10, 2), (5, 10, 2), (5, 10, 2), (7, 10, 2), (9, 0, 9), (9, 1, 9), (11, 1, 9)]


@pytest.mark.parametrize("docs", [256, 4])
def test_ngram_join_hot_groups(spark, monkeypatch, docs):
    monkeypatch.setattr(ngram_join, "HOT_ROWS", 3)
    monkeypatch.setattr(ngram_join, "HOT_KEYS", 10)
    monkeypatch.setattr(ngram_join, "BLOCK_DOCS", docs)
    rows = [*ROWS, *((200 + k, None) for k in range(30)), *((300 + k, "the same words in all of these") for k in range(30))]
    got = {r[0]: (r[1], r[2]) for r in ngram_join.jaccard_components(frame(spark, rows), 3, 90).collect()}
    assert got == components(rows, 3, 90)


def test_parts_keep_every_link():
    rnd = np.random.default_rng(1)
    for percent in (80, 90):
        for _ in range(400):
            size = int(rnd.integers(1, 60))
            x = np.unique(rnd.integers(0, 1 << 63, size, dtype=np.uint64))
            y = np.unique(np.concatenate([x[rnd.random(len(x)) < 0.93], rnd.integers(0, 1 << 63, int(rnd.integers(0, 4)), dtype=np.uint64)]))
            both, union = len(np.intersect1d(x, y)), len(np.union1d(x, y))
            if both and 100 * both >= percent * union:
                weigh = lambda u: (u % np.uint64(3) + np.uint64(1)).astype(np.int64)
                assert len(np.intersect1d(ngram_join.part_hashes(x, weigh(x), percent), ngram_join.part_hashes(y, weigh(y), percent)))


def test_overlaps():
    rnd = np.random.default_rng(3)
    sets = [np.unique(rnd.integers(0, 90, 40)).astype(np.uint64) for _ in range(30)]
    got = ngram_join.overlaps(sets[:17], sets[17:])
    assert got.tolist() == [[len(np.intersect1d(x, y)) for y in sets[17:]] for x in sets[:17]]


# quality rules


def test_quality(spark):
    for r in quality.judge(frame(spark)).collect():
        t = r.text or ""
        w = WORDS.findall(t)
        seen = Counter(tuple(w[k : k + 5]) for k in range(len(w) - 4))
        hit = {k + j for k in range(len(w) - 4) if seen[tuple(w[k : k + 5])] > 1 for j in range(5)}
        lines = [x for x in t.split("\n") if WORDS.search(x)]
        assert (r.n_words, r.word_chars, r.n_symbols, r.n_dup_lines, r.n_repeat_words) == (len(w), sum(map(len, w)), len(re.findall(r"[#*$%&|<>]", t)), len(lines) - len(set(lines)), len(hit)), r.doc_id
        assert r.base_failed == (len(w) < 10 or 100 * len(hit) > 20 * len(w))
    assert quality.judge(empty(spark)).count() == 0
    assert quality.keep_good(frame(spark)).columns == SCHEMA.replace(" long", "").replace(" string", "").replace(" int", "").split(", ")


def test_quality_can_be_filtered(spark):
    rows = {r.doc_id: r for r in quality.judge(frame(spark)).collect()}
    kept = {i for i, r in rows.items() if r.kept}
    assert kept and {r.doc_id for r in quality.judge(frame(spark)).filter("kept").collect()} == kept
    assert {r.doc_id for r in quality.keep_good(frame(spark)).collect()} == kept
    few = quality.judge(frame(spark)).filter("n_repeat_words > 0 and n_dup_lines = 0").select("doc_id")
    assert {r.doc_id for r in few.collect()} == {i for i, r in rows.items() if r.n_repeat_words and not r.n_dup_lines}


def test_quality_is_native(spark):
    plan = quality.judge(frame(spark))._jdf.queryExecution().executedPlan().toString()
    assert not re.search("Python|Arrow|Pandas", plan)


# line dedup


@pytest.mark.parametrize("parts", [1, 5])
def test_line_dedup(spark, parts):
    got = {r[0]: tuple(r[1:4]) for r in line_dedup.line_digest(frame(spark, parts=parts)).collect()}
    assert got == line_dedup.brute_force(ROWS)


def test_line_dedup_hot_line_over_partitions(spark):
    line = "a line that every single document of this table holds, twice"
    rows = [(k, f"{line}\nown text number {k} that is long enough to be looked at\n{line}") for k in range(400)]
    spark.conf.set("spark.sql.adaptive.coalescePartitions.enabled", "false")
    try:
        got = {r[0]: tuple(r[1:4]) for r in line_dedup.line_digest(frame(spark, rows, 8)).collect()}
    finally:
        spark.conf.unset("spark.sql.adaptive.coalescePartitions.enabled")
    assert got == line_dedup.brute_force(rows)
    assert sum(v[1] for v in got.values()) == 2 * 399


def test_line_dedup_odd_tables(spark):
    assert line_dedup.line_digest(empty(spark)).count() == 0
    line = "x" * 50
    out = line_dedup.drop_shared_lines(frame(spark, [(None, line), *((k, f"{line}\ny") for k in range(5))])).collect()
    assert {r.doc_id: r.text for r in out} == {None: "", **dict.fromkeys(range(4), "y"), 4: f"{line}\ny"}


@pytest.mark.parametrize("parts", [1, 4])
def test_line_dedup_rows_of_one_id_keep_lines_of_their_own(spark, parts):
    line = "a line that is shared by all of these documents, if by nothing else"
    rows = [(1, f"{line}\nfirst"), (1, f"keep me first\n{line}\nsecond line"), (None, f"{line}\nan own line"), (None, f"other own line\n{line}"), *((k, f"{k}\n{line}") for k in range(2, 6))]
    want = ["1 first", "1 keep me first second line", "None an own line", "None other own line", "2 2", "3 3", "4 4", f"5 5 {line}"]
    out = line_dedup.drop_shared_lines(frame(spark, rows, parts)).collect()
    assert sorted(f"{r.doc_id} {r.text}".replace("\n", " ") for r in out) == sorted(want)


def test_bitmaps():
    for n, lost in ((1, [0]), (9, [8]), (40, [0, 7, 8, 31])):
        keep = line_dedup.unpack_bitmap(line_dedup.pack_bitmap(np.array(lost)), n)
        assert np.flatnonzero(~keep).tolist() == lost


# decontamination


def test_decontamination(spark):
    base = dict(ROWS)[10].split(" ")
    items = [(1, " ".join(base[30:45])), (2, "Two"), (3, None), (10, "nothing of this occurs anywhere in the texts at all, does it"), (2, "x1 x1"), (7, " ".join(base[33:43]))]
    bench = spark.createDataFrame(items, "item_id long, text string")
    want = decontaminate.brute_force(ROWS, [(str(i), t) for i, t in items if t is not None])
    for limit in (1 << 20, 60):
        assert {r[0]: tuple(r[1:6]) for r in decontaminate.leak_digest(frame(spark), bench, limit=limit).collect()} == want
    assert any(v[4] for v in want.values())
    assert {r.doc_id for r in decontaminate.drop_leaks(frame(spark), bench).collect()} == {i for i, v in want.items() if not v[4]}
    none = spark.createDataFrame([], "item_id long, text string")
    assert not any(r.contaminated for r in decontaminate.leak_digest(frame(spark), none).collect())
    assert decontaminate.leak_digest(empty(spark), bench).count() == 0


@pytest.mark.parametrize("limit", [1 << 20, 30])
def test_decontamination_of_rows_that_share_an_id(spark, limit):
    rows = [(None, "say the hidden words"), (None, "nothing of it is in this text"), (4, "hidden words"), (4, "clean"), (4, None)]
    bench = spark.createDataFrame([(1, "The hidden words"), (2, "hidden words"), (3, "quite another item"), (None, "and one more of them")], "item_id long, text string")
    want = [decontaminate.brute_force([r], [("1", "The hidden words"), ("2", "hidden words"), ("3", "quite another item"), ("x", "and one more of them")])[r[0]] for r in rows]
    got = decontaminate.leak_digest(frame(spark, rows), bench, limit=limit).collect()
    assert sorted((str(r.doc_id), *r[1:]) for r in got) == sorted((str(i), *w) for (i, _), w in zip(rows, want, strict=True))


# tokenizers


def encodings():
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(_tokenizer_assets.path("word_bpe_49k.json"))
    t.encode_special_tokens = True
    return pieces.rank_encoder(RANKS, PATTERN).encode_ordinary, lambda x: t.encode(x, add_special_tokens=False).ids


def test_pieces_encode_as_whole_texts():
    rnd = random.Random(1)
    signs = list("ab Zé\n\t\r\x0b\x0c'’s.,!19²Ⅷ中\u00a0\u2003\u3000\u0085\u0301İΣς😀_-|<>ñ're've'll'd\u200b\x1c\x7f\x00ﬁ")
    texts = [t for _, t in ROWS] + ["".join(rnd.choice(signs) for _ in range(rnd.randint(0, 50))) for _ in range(3000)]
    whole = encodings()
    for cache, cut, encode in ((pieces.rank_cache(RANKS, PATTERN), pieces.covering_pieces, whole[0]), (pieces.file_cache(_tokenizer_assets.path("word_bpe_49k.json")), pieces.blank_separated_pieces, whole[1])):
        for at, to, data, offsets in textvec.slices(pa.array(texts), 5000):
            starts, ends, first = cut(data, offsets)
            ids, pos = cache.ids(data, starts, ends)
            for k in range(to - at):
                assert ids[pos[first[k]] : pos[first[k + 1]]].tolist() == list(encode(texts[at + k] or "")), texts[at + k]


def test_pieces_around_a_changed_word_are_hashed_once(monkeypatch):
    rnd, n = np.random.default_rng(2), 95
    m = rnd.integers(0, 1 << 24, (20, n)).astype(np.uint32)
    seen, piece = [], substring_dedup.Contexts.piece
    monkeypatch.setattr(substring_dedup.Contexts, "piece", lambda self, a, b: (seen.append((id(self), a, b)), piece(self, a, b))[1])
    assert len(list(substring_dedup._changed_word_keys(substring_dedup.Contexts(m, np.zeros(20, np.int64), np.full(20, n), 50, 0.8)))) > 100
    left = [x for x in seen if x[1] < 45 and x[2] <= 45]
    assert len(left) == len(set(left))


def test_shared_keys_of_one_label_are_left_out():
    key, row = np.array([5, 5, 7, 7, 5], np.uint64), np.array([0, 2, 1, 3, 4])
    assert [x.tolist() for x in substring_dedup._shared(key, row)] == [[2, 3, 4], [0, 1, 0]]
    assert [x.tolist() for x in substring_dedup._shared(key, row, np.array([0, 1, 0, 3, 0]))] == [[3], [1]]


def test_new_pieces_of_letters_are_encoded_as_one_text():
    from tokenizers import Tokenizer

    cache = pieces.file_cache(_tokenizer_assets.path("word_bpe_49k.json"))
    tokenizer, rnd = Tokenizer.from_file(_tokenizer_assets.path("word_bpe_49k.json")), random.Random(5)
    for letters in ("abcdeXYZ", "abñüßΣ中", "abİ", "abcd19'-"):
        new = ["".join(rnd.choice(letters) for _ in range(rnd.randint(1, 9))) for _ in range(3000)]
        flat, sizes = cache.encode([x.encode() for x in new])
        ends = np.cumsum(sizes)
        assert [flat[b - n : b].tolist() for b, n in zip(ends, sizes, strict=True)] == [tokenizer.encode(x, add_special_tokens=False).ids for x in new]


def test_numbers_of_hashes():
    rnd, known, numbers = np.random.default_rng(3), {}, pieces.Numbers(16)
    for _ in range(40):
        # many on one place: only the low bits of a few values differ
        h = np.unique(rnd.integers(1, 1 << 62, 200, dtype=np.uint64) << np.uint64(rnd.integers(0, 50)) | np.uint64(1))
        assert numbers.find(h).tolist() == [known.get(x, -1) for x in h.tolist()]
        new = h[numbers.find(h) < 0]
        known |= {x: len(known) + k for k, x in enumerate(new.tolist())}
        numbers.add(new)
    assert numbers.find(np.array(list(known), np.uint64)).tolist() == list(known.values())


def test_a_full_cache_starts_anew():
    cache = pieces.PieceCache(lambda new: (np.array([b for x in new for b in x], np.int32), np.array([len(x) for x in new])), most=5)
    for text in (b"abc", b"abcd", b"cdefghij", b"xyz", b"zyxabc"):
        at = np.arange(len(text))
        assert cache.ids(np.frombuffer(text, np.uint8), at, at + 1)[0].tolist() == list(text)


def test_bpe(spark, monkeypatch):
    monkeypatch.setattr(bpe, "BLOCK_WORDS", 60)
    encode = encodings()[0]
    got = {r[0]: tuple(r[1:4]) for r in bpe.token_digest(frame(spark), RANKS, PATTERN).collect()}
    sha = lambda b: hashlib.sha256(b).hexdigest()
    assert got == {i: (len(x := encode(t or "")), sha(" ".join(map(str, x)).encode()), sha((t or "").encode())) for i, t in ROWS}
    encoded = bpe.encode(frame(spark), RANKS, PATTERN)
    assert {r.doc_id: bytes(r.data).decode() for r in bpe.decode(encoded, RANKS).collect()} == {i: t or "" for i, t in ROWS}
    assert bpe.token_digest(empty(spark), RANKS, PATTERN).count() == 0


def test_token_store(spark):
    encode = encodings()[1]
    got = {r[0]: tuple(r[1:]) for r in token_store.round_trip(frame(spark), _tokenizer_assets.path("word_bpe_49k.json"), 2).collect()}
    start, want = 0, {}
    for i, t in sorted(ROWS):
        ids = [*encode(t or ""), 2]
        want[i] = (start, len(ids), zlib.crc32(np.array(ids, "<u4").tobytes()))
        start += len(ids)
    assert got == want
    assert token_store.round_trip(empty(spark), _tokenizer_assets.path("word_bpe_49k.json"), 2).count() == 0


def test_token_counts(spark):
    path = _tokenizer_assets.path("byte_bpe_multi_50k.tiktoken")
    encode = pieces.rank_encoder(path, PATTERN).encode_ordinary
    want = {i: len(encode(t or "")) for i, t in ROWS}
    assert {r.doc_id: r.n_tokens for r in token_counts.document_counts(frame(spark), path, PATTERN, 50256).collect()} == want
    folder = shared_path(spark, "flat-test")
    order = token_counts.write_flat(frame(spark), folder, path, PATTERN, 50256)
    for block in (7, 64, 10_000):  # documents that begin and end in the same, the next, or a far block
        counted = token_counts.count_flat(spark, folder, 50256, block)
        assert {r.doc_id: r.n_tokens for r in order.join(counted, ["file", "position"]).collect()} == want
        assert counted.filter("open").count() == 0
    system, root = token_counts._opened(folder)
    with system.open_output_stream(f"{root}/tokens-900000.u16") as f:
        f.write(np.array([5, 50256, 50256, 6, 7], "<u2").tobytes())
    tail = token_counts.count_flat(spark, folder, 50256, 2).filter("file = 'tokens-900000.u16'").orderBy("position").collect()
    assert [(r.n_tokens, r.open) for r in tail] == [(1, False), (0, False), (2, True)]


# chat formatting


def test_chat_round_trip():
    rnd = random.Random(3)
    bits = ["\\", "</turn>", " ", "\n", "### ", "User:", "Role ", '"a": ', "x", "</", "turn>"]
    for _ in range(3000):
        turns = [(rnd.choice(["user", "assistant", "system", "", 'x"\\']), "".join(rnd.choice(bits) for _ in range(rnd.randint(0, 8)))) for _ in range(rnd.randint(0, 4))]
        text, read, spans = chat.format_turns(turns)
        assert read == turns and chat.parse(text)[0] == turns
        assert [chat.unescape(text[a:b]) for a, b in spans] == [t for r, t in turns if r == "assistant"]
    assert chat.parse("### User: a </turn> b </turn>\n") is None
    assert chat.format_turns([("user", "plain text")])[0] == "### User: plain text </turn>\n"


def test_chat_frames(spark):
    rows = [(1, 1, "assistant", "b"), (1, 0, "user", None), (2, None, None, "é\n</turn>"), (2, 3, "assistant", "\\</turn>"), (None, 0, "user", "x"), (2, 3, "assistant", "\\</turn>")]
    df = spark.createDataFrame([(*r, 0) for r in rows], "conv_id long, turn long, role string, text string, formatted int")
    got = {r.conv_id: r for r in chat.read_back(chat.format_conversations(df)).collect()}
    assert {k: v.n_turns for k, v in got.items()} == {1: 2, 2: 3, None: 1}
    assert got[2].loss_sha256 == hashlib.sha256(b"\\</turn>\\</turn>").hexdigest() and got[2].loss_chars == 16
    assert got[1].turns_sha256 == hashlib.sha256(b"user\n\nassistant\nb\n").hexdigest()
    assert chat.format_conversations(df.limit(0)).count() == 0


# HTML extraction

PAGE = """<!DOCTYPE html><html><head><title>T &amp; U</title><style>p{}</style><script>var t="</p>";</script></head><body><header>Site</header>
<nav><ul><li><a href="/a">Menu</a></li></ul></nav><!-- ad --><div class="ad">Buy now, it is cheap. Really, it is.</div>%s
<aside>Side, bar. Text, here.</aside><form><p>Search, please. Now.</p></form><footer>&copy; all, rights. Reserved.</footer></body></html>"""


@pytest.mark.parametrize(
    ("body", "want"),
    [
        ("<article><h1>T &amp; U</h1><p>First,\n  line &lt;x&gt;.</p><p><b>Bold<br><p>Next. One, two.</article>", "T & U\nFirst, line <x>.\nBold\nNext. One, two."),
        ("<main><div><p>Long text, with signs. And more of it, to be sure.</p><ul><li>item</li></ul></div><div id=comments><p>Reader said, hello. Twice.</p></div></main>", "Long text, with signs. And more of it, to be sure.\nitem"),
        ("<div class=content><h2>Head</h2><p>Long text, with signs. And more of it, to be sure.</p><p>End.</p></div>", "Head\nLong text, with signs. And more of it, to be sure.\nEnd."),
        ("<article></article>", ""),
        ("<article><p>no signs here</p></article>", "no signs here"),
        ("<article><p>cut off, in the mid", "cut off, in the mid"),
    ],
)
def test_html(body, want):
    page = PAGE % body
    assert html_extract.extract(page.partition("\n<aside")[0] if body.endswith("mid") else page) == want


_LEGAL = "<div class=legal>" + "<p>The contract, as read, binds both sides; neither may leave it, save by notice.</p>" * 4 + "</div>"
_PROSE = "<p>Long text, with signs. And more of it, to be sure, as texts go.</p>" * 3


def test_html_ratios_decide(monkeypatch):
    doubtful = PAGE % f"<article>{_PROSE}{_LEGAL}<div class=tags>one two</div></article>"
    plain = PAGE % f"<div><div>{_PROSE}</div><div><p>home</p></div></div><div><span>top</span></div>"
    text = html_extract.extract(doubtful)
    assert "binds both sides" in text and "one two" not in text
    assert html_extract.extract(plain).startswith("Long text") and "top" not in html_extract.extract(plain)
    monkeypatch.setattr(html_extract, "path_ratios", lambda chunks, reach=1: {c.path: 1.0 for c in chunks})
    assert "one two" in html_extract.extract(doubtful)


class Plain(HTMLParser):
    """The text inside article elements by the library's parser, for pages whose other parts lie outside."""

    def __init__(self):
        super().__init__(convert_charrefs=True)
        self.depth, self.blocks = 0, [""]

    def handle_starttag(self, tag, attrs):
        self.depth += tag == "article"
        if tag not in ("b", "a", "i"):
            self.blocks.append("")

    def handle_endtag(self, tag):
        self.depth -= tag == "article"
        if tag not in ("b", "a", "i"):
            self.blocks.append("")

    def handle_data(self, data):
        if self.depth:
            self.blocks[-1] += data


@pytest.mark.parametrize("size", ["sf0.001", "sf0.01"])
def test_html_over_the_whole_table(spark, size):
    pages = spark.read.parquet(f"/root/testdata/{size}/pages.parquet")
    got = {r.page_id: (r.text, r.n_chars) for r in html_extract.extract_pages(pages).collect()}
    for r in pages.collect():
        parser = Plain()
        parser.feed(r.html or "")
        parser.close()
        text = "\n".join(x for x in (re.sub(r"\s+", " ", b).strip() for b in parser.blocks) if x)
        assert got[r.page_id] == (text, len(text))


def test_html_frames(spark):
    df = spark.createDataFrame([(1, "u", None, 9), (2, None, "", 9), (None, "v", PAGE % "<article>A, b. C</article>", 9)], "page_id long, url string, html string, text int")
    got = {r.url: (r.page_id, r.text, r.n_chars) for r in html_extract.extract_pages(df).collect()}
    assert got == {"u": (1, "", 0), None: (2, "", 0), "v": (None, "A, b. C", 7)}
    assert html_extract.extract_pages(df.limit(0)).count() == 0


# substring dedup


def test_compact_windows_cover_every_wide_range():
    rnd = np.random.default_rng(5)
    for n in (10, 40, 90):
        for high in (5, 1000):  # with and without ties
            h = rnd.integers(0, high, n).astype(np.uint64)
            low = set(h[substring_dedup.compact_windows(h, 8)].tolist())
            for a in range(n - 7):
                for b in range(a + 8, n + 1):
                    assert int(h[a:b].min()) in low


def test_substring_dedup(spark):
    rows = [*ROWS, (None, dict(ROWS)[10])]
    out = substring_dedup.shared_passages(frame(spark, rows)).collect()
    text = {i: words(t) for i, t in ROWS}
    held = defaultdict(set)
    for i, w in text.items():
        for k in range(len(w) - 49):
            held[tuple(w[k : k + 50])].add(i)
    exact = set().union(*(v for v in held.values() if len(v) > 1))
    assert exact <= {x for r in out for x in (r.doc_id, r.other_id)} <= exact | {i for i, _ in ROWS if 30 <= i < 42}
    for r in out:
        assert r.jaccard >= 0.8 and r.doc_id != r.other_id
        if r.jaccard == 1.0:
            assert text[r.doc_id][r.start_word : r.end_word] == text[r.other_id][r.other_start : r.other_end]
    assert substring_dedup.shared_passages(empty(spark)).count() == 0


def test_every_document_with_a_shared_passage_has_rows_of_its_own(spark, tmp_path):
    held = " ".join(f"held{k}" for k in range(60))
    rows = [(k, f"x{k} " * 5 + (held if k < 12 else " ".join(f"own{k}x{j}" for j in range(60)))) for k in range(20)]
    frame(spark, rows).write.parquet(f"{tmp_path}/documents.parquet")
    out = llm_queries.op9_substring_dedup(spark, str(tmp_path)).collect()
    assert {r.doc_id for r in out} == {r.other_id for r in out} == set(range(12))
    assert {(r.doc_id, r.other_id, r.start_word, r.other_start) for r in out} == {(r.other_id, r.doc_id, r.other_start, r.start_word) for r in out}


def test_substring_dedup_tries_versions_that_neither_end_of_a_signature_holds(spark):
    words_ = lambda tag, n: [f"{tag}{k}" for k in range(n)]
    line = words_("line", 12)  # in all documents
    held = words_("left", 19) + line + words_("right", 19)  # 50 words, in four documents only
    rows = [(k, " ".join(words_(f"a{k}x", 60) + (held if k in (41, 47, 52, 58) else line) + words_(f"b{k}x", 60))) for k in range(30, 70)]
    out = substring_dedup.shared_passages(frame(spark, rows)).collect()
    assert {x for r in out for x in (r.doc_id, r.other_id)} == {41, 47, 52, 58}
    assert {(r.start_word, r.end_word, r.other_start, r.other_end, r.jaccard) for r in out} == {(60, 110, 60, 110, 1.0)}


def similar_windows(x, y, words_=50, similarity=0.8):
    """Whether two word lists share windows of so many words at this similarity."""
    sets = lambda t: [{tuple(t[k + i : k + i + 5]) for i in range(words_ - 4)} for k in range(len(t) - words_ + 1)]
    return any(len(a & b) >= similarity * len(a | b) for a in sets(x) for b in sets(y))


def edited(rnd, t, most, fresh):
    t = list(t)
    for _ in range(rnd.randint(0, most)):
        p, op = rnd.randrange(len(t)), rnd.choice("sid")
        if op == "d":
            del t[p]
        else:
            t[p : p + (op == "s")] = [next(fresh)]
    return t


def merged(n, pairs):
    of = list(range(n))
    for a, b in pairs:
        of = [of[a] if x == of[b] else x for x in of]
    return {frozenset(k for k in range(n) if of[k] == x) for x in of}


@pytest.mark.parametrize("small", [512, 2])  # 2: by pieces around a changed word
@pytest.mark.parametrize("seed", [1, 2, 3])
def test_link_contexts_joins_what_all_pairs_join(monkeypatch, small, seed):
    monkeypatch.setattr(substring_dedup, "SMALL", small)
    rnd, fresh, n = random.Random(seed), iter(range(10**6, 10**7)), 60
    rows = []
    for k in range(n):
        left, right = (edited(rnd, range(1000 * (k % 3) + at, 1000 * (k % 3) + at + 45), 2, fresh) for at in (0, 50))
        pad = [next(fresh) for _ in range(90)]
        rows.append((pad[:45] + left)[-45:] + [1, 2, 3, 4, 5] + (right + pad[45:])[:45])
    held = substring_dedup.Contexts(np.array(rows, np.uint64), np.zeros(n, np.int64), np.full(n, 95), 50, 0.8)
    i, j, start, end, other, jaccard = substring_dedup.link_contexts(held, np.zeros(n, np.int64))

    def run(x, y):
        k = next((k for k in range(45) if x[44 - k] != y[44 - k]), 45)
        return k + 5 + next((k for k in range(45) if x[50 + k] != y[50 + k]), 45)

    every = [(a, b) for a in range(n) for b in range(a) if run(rows[a], rows[b]) >= 25 and similar_windows(rows[a], rows[b])]
    assert merged(n, zip(i.tolist(), j.tolist(), strict=True)) == merged(n, every) and any(x < 1 for x in jaccard)
    for a, b, s, e, o, x in zip(i, j, start, end, other, jaccard, strict=True):
        assert rows[a][s:e] == rows[b][o : o + e - s] and e - s >= 50 if x == 1 else similar_windows(rows[a][s:e], rows[b][o : o + e - s])


@pytest.mark.parametrize(("seed", "hot"), [(5, 40_000), (6, 40_000), (5, 4), (6, 3)])  # 3 and 4: signatures in many blocks
def test_substring_dedup_against_brute_force(spark, monkeypatch, seed, hot):
    monkeypatch.setattr(substring_dedup, "HOT", hot)
    rnd, fresh = random.Random(seed), iter(range(10**6, 10**7))
    bind = substring_dedup._join
    monkeypatch.setattr(substring_dedup, "_join", lambda batches, hot=hot, bind=bind: (setattr(substring_dedup, "HOT", hot), bind(batches))[1])  # in the workers too
    passages = [range(1000 * k, 1000 * k + rnd.randint(50, 60)) for k in range(3)]
    texts = []
    for k in range(16):
        t = [next(fresh) for _ in range(rnd.randint(0, 30))] + edited(rnd, passages[k % 3], 3, fresh) + [next(fresh) for _ in range(rnd.randint(0, 30))]
        texts.append(t)
    found = substring_dedup.shared_passages(frame(spark, [(k, " ".join(f"w{x}" for x in t)) for k, t in enumerate(texts)])).collect()
    every = [(a, b) for a in range(16) for b in range(a) if similar_windows(texts[a], texts[b])]
    assert every and merged(16, [(r.doc_id, r.other_id) for r in found]) == merged(16, every)
    for r in found:
        assert similar_windows(texts[r.doc_id][r.start_word : r.end_word], texts[r.other_id][r.other_start : r.other_end], 50, r.jaccard)


def test_whole_signatures():
    rnd = random.Random(2)
    for least, most in ((1, None), (5, None), (5, 4), (1, 2)):
        values = sorted(rnd.randrange(12) for _ in range(60))
        at, batches = 0, []
        while at < 60:
            size = rnd.randint(0, 9)
            batches.append(pa.record_batch([pa.array(values[at : at + size], pa.int64())], names=["v"]))
            at += size
        parts = defaultdict(list)
        out = []
        for (column,), part in substring_dedup._whole_signatures(iter(batches), least, most):
            rows = column.to_pylist()
            out += rows
            for v in set(rows):
                parts[v].append((part, rows.count(v)))
        assert out == values
        for v, found in parts.items():
            assert [p for p, _ in found] == list(range(len(found))) if len(found) > 1 else values.count(v) == found[0][1]
            assert len(found) == 1 or most and all(n <= most + 9 for _, n in found)  # and what is left of the batch


def test_substring_dedup_reports_whole_runs_and_rows_of_one_id(spark):
    long = [f"a{k}" for k in range(400)]
    rows = [(3, " ".join(["x", *long, "y"])), (9, " ".join(long)), (9, " ".join(f"b{k}" for k in range(70))), (4, " ".join(f"b{k}" for k in range(60))), (None, " ".join(long))]
    got = sorted(tuple(r) for r in substring_dedup.shared_passages(frame(spark, rows)).collect())
    assert got == [(3, 9, 1, 401, 0, 400, 1.0), (4, 9, 0, 60, 0, 60, 1.0)]


def test_cut_passages(spark):
    docs = frame(spark, [(1, "a b  c d"), (2, "x a b c y"), (3, None), (None, "a b c"), (4, "")])
    spans = spark.createDataFrame([(1, 2, 0, 3, 1, 4), (1, 2, 0, 2, 1, 3)], "doc_id long, other_id long, start_word int, end_word int, other_start int, other_end int")
    out = substring_dedup.cut_passages(docs, spans)
    assert out.columns == docs.columns
    assert {r.doc_id: r.text for r in out.collect()} == {1: "a b  c d", 2: "x y", 3: None, None: "a b c", 4: ""}


def test_compact_windows_hold_each_range_s_first_smallest_place():
    rnd = np.random.default_rng(6)
    for n in (10, 40, 90):
        for high in (2, 5, 1000):
            h = rnd.integers(0, high, n).astype(np.uint64)
            places = set(substring_dedup.compact_windows(h, 8))
            for a in range(n - 7):
                for b in range(a + 8, n + 1):
                    assert a + int(h[a:b].argmin()) in places


def test_substring_dedup_finds_a_passage_beside_a_line_that_is_elsewhere(spark):
    line, passage = [f"l{k}" for k in range(20)], [f"p{k}" for k in range(50)]
    changed = [*passage[:32], "other", *passage[33:]]
    fill = lambda tag, n: [f"{tag}{k}" for k in range(n)]
    x, y = [*fill("a", 60), *line, *passage, *fill("b", 60)], [*line, *fill("c", 80), *changed, *fill("d", 80)]
    found = substring_dedup.shared_passages(frame(spark, [(1, " ".join(x)), (2, " ".join(y))])).collect()
    assert [tuple(r)[:6] for r in found] == [(1, 2, 80, 130, 100, 150)] and abs(found[0].jaccard - 41 / 51) < 1e-9
