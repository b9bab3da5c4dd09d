"""Each query against a brute-force version, on a whole small table and on awkward rows."""

import hashlib
import re
import zlib
from collections import Counter, defaultdict

import pytest
from pyspark.sql import functions as F

from chronowalk.llm.queries import queries

SF = "/root/testdata/sf0.001"
W = re.compile(r"[^\x20\x09-\x0D]+")
LONG = "lorem ipsum dolor " * 9000
AWKWARD = [
    (1, None, None, None, None),
    (2, "", "en", "b", 0),
    (3, "one", "en", None, 3),
    (None, "two words", "en", "a", 9),
    (5, LONG, "en", "a", len(LONG)),
    (5, LONG, "en", "a", len(LONG)),
    (7, "mail a.b@c.de or +1 (234) 555-6789 \n\n xé中\U0001f600 <|endoftext|>", "en", "é", 60),
    (8, "mail a.b@c.de or +1 (234) 555-6789 \n\n xé中\U0001f600 <|endoftext|>", "en", "a", 60),
    (9, "\x0b\x0c \t", "en", "a", 4),
    (10, " ".join(f"w{i}" for i in range(400)), "en", "a", 10),
    (11, " ".join(f"w{i}" for i in range(3, 400)), "en", "a", 10),
]
SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"


@pytest.fixture(scope="module", params=["given", "awkward", "empty"])
def data(request, spark, tmp_path_factory):
    """Folder and rows of documents; the awkward tables also have columns that clash with an operator's own."""
    if request.param == "given":
        folder = SF
    else:
        folder = str(tmp_path_factory.mktemp(request.param))
        rows = AWKWARD if request.param == "awkward" else []
        docs = spark.createDataFrame(rows, SCHEMA)
        for c in ("size", "h", "hub", "label", "chunk", "fingerprint", "score", "kept", "node"):
            docs = docs.withColumn(c, F.lit("clash"))
        docs.write.parquet(f"{folder}/documents.parquet")
        spark.createDataFrame([(3, 1, None), (None, 1, 1), (10, 1, 1)] if rows else [], "doc_id long, quality int, toxic int").write.parquet(f"{folder}/labels.parquet")
    return folder, spark.read.parquet(f"{folder}/documents.parquet").select("doc_id", "text", "source").collect()


def run(spark, name, folder):
    q = next(f for k, f in queries().items() if k.startswith(name + "_"))
    return q(spark, folder).collect()


def utf8(text):
    return (text or "").encode()


def words(text):
    return W.findall(text or "")


def same(got, want):
    assert Counter(map(repr, got)) == Counter(map(repr, want))


def test_op2(spark, data):
    folder, docs = data
    got = run(spark, "op2", folder)
    same([(r.doc_id, r.size, r.text_crc32) for r in got], [(d.doc_id, len(utf8(d.text)) + 8, zlib.crc32(utf8(d.text))) for d in docs])
    per = defaultdict(list)
    for r in got:
        assert 0 <= r.shard < 24 and r.law == "rows" and r.grown_shard is None
        per[r.shard].append(r.slot)
    counts = [len(per[k]) for k in range(24)]
    assert max(counts) - min(counts) <= 1
    assert all(sorted(v) == list(range(len(v))) for v in per.values())
    groups = defaultdict(list)
    for r in got:
        groups[r.text_crc32, r.size].append(r.shard)
    cut = sum(len(set(v)) - 1 for v in groups.values())
    if len(docs) > 100:
        assert cut <= 0.25 * sum(len(v) - 1 for v in groups.values())


def test_op3(spark, data):
    folder, docs = data
    got = run(spark, "op3", folder)
    fold = lambda i: i is not None and zlib.crc32(str(i).encode()) % 4 == 2
    same([(r.doc_id, r.held_out) for r in got], [(d.doc_id, fold(d.doc_id)) for d in docs])
    assert all(0 <= r.score <= 1 and r.predicted == (r.score >= 0.3) for r in got)


def test_op4(spark, data):
    folder, docs = data
    got = run(spark, "op4", folder)
    size = defaultdict(int)
    for d in docs:
        size[d.source] += len(words(d.text))
    names = sorted(size, key=lambda s: (s is None, s or ""))
    weight = {s: (5, 2, 1)[i % 3] for i, s in enumerate(names)}
    left, open_, target = sum(size.values()), set(names), dict.fromkeys(names, 0.0)
    while open_:
        share = {s: left * weight[s] / sum(weight[o] for o in open_) for s in open_}
        full = {s for s in open_ if share[s] > 3 * size[s]}
        target.update({s: 3.0 * size[s] for s in full} if full else share)
        left -= sum(3 * size[s] for s in full)
        open_ -= full or open_
    count = Counter(map(repr, [(d.doc_id, len(words(d.text)), size[d.source], round(target[d.source], 4)) for d in docs]))
    assert Counter(map(repr, [(r.doc_id, r["size"], r.source_size, round(r.target, 4)) for r in got])) == count
    taken, by_id = defaultdict(int), {d.doc_id: d.source for d in docs}
    for r in got:
        assert 0 <= r.taken <= 3 * r["size"]
        taken[by_id[r.doc_id]] += r.taken
    for s in names:
        assert abs(taken[s] - target[s]) <= max(2, 0.005 * target[s])
    same(run(spark, "op4", folder), got)


def test_op6(spark, data):
    folder, docs = data
    got = run(spark, "op6", folder)
    want = []
    for d in docs:
        ws, text = words(d.text), d.text or ""
        tri = Counter(tuple(ws[i : i + 3]) for i in range(len(ws) - 2))
        cover = {j for i in range(len(ws) - 2) if tri[tuple(ws[i : i + 3])] > 1 for j in range(i, i + 3)}
        lines, dup = set(), 0
        for line in text.split("\n"):
            if W.search(line):
                dup += line in lines
                lines.add(line)
        failed = len(ws) < 50 or 100 * len(cover) > 50 * len(ws)
        want.append((d.doc_id, len(ws), sum(map(len, ws)), len(re.findall(r"[#*$%&|<>]", text)), dup, len(cover), failed))
    same([tuple(r)[:7] for r in got], want)
    assert all(not r.kept or not r.base_failed for r in got)


def luhn(s):
    return sum(sum(divmod(int(c) * (1 + i % 2), 10)) for i, c in enumerate(reversed(s))) % 10 == 0


def test_op10(spark, data):
    folder, docs = data
    got = run(spark, "op10", folder)
    rules = (
        ("email", r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", lambda s: True),
        ("ip", r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", lambda s: all(int(x) <= 255 for x in s.split("."))),
        ("card", r"[0-9]([\x20-]?[0-9])+", lambda s: 13 <= len(re.sub("[ -]", "", s)) <= 19 and luhn(re.sub("[ -]", "", s))),
        ("phone", r"\+[0-9][\x20().0-9-]+[0-9]", lambda s: 9 <= sum(c.isdigit() for c in s) <= 15),
    )
    want, base = [], {}
    for d in docs:
        found = [(k, m.start(), m.end()) for k, rx, ok in rules for m in re.finditer(rx, d.text or "") if ok(m[0])]
        listed = ",".join(f"{k}:{s}:{e}" for k, s, e in found)
        base[d.doc_id] = {f"{k}:{s}:{e}" for k, s, e in found}
        want.append((d.doc_id, *[sum(f[0] == k for f in found) for k in ("email", "ip", "card", "phone")], hashlib.sha256(listed.encode()).hexdigest()))
    same([tuple(r)[:6] for r in got], want)
    assert all(base[r.doc_id] <= set(r.spans.split(",")) for r in got)


@pytest.mark.parametrize("text", ["a@b@c.d x@y", "..@a.b@c.de", "1.2.3.4.5.6.7.8 1.2.3", "a@b.c@d.e@f.g", "+1+12 345 6789)", "4111 1111 1111 1111-5", "x@@y.z 9@9.9", "%a@b-.c..d@e.f"])
def test_emails_without_scanning(text):
    from chronowalk.llm import pii

    assert list(pii._emails(text)) == [m.span() for m in pii.EMAIL_RE.finditer(text)]
    assert [m.span() for m in pii.IP_RE.finditer(text)] == [m.span() for m in re.finditer(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", text)]


def test_segments_beyond_base():
    from chronowalk.llm import pii

    model = pii.trained()
    text = 'call (017) 555-7713 or token = "f3ef4d6b2755a36d7d9c25bd72c4d5f67e061fda" in 2024, 3.5 of 10'
    assert {(k, text[s:e]) for k, s, e in pii.all_spans(text, model)} == {("phone", "(017) 555-7713"), ("secret", "f3ef4d6b2755a36d7d9c25bd72c4d5f67e061fda")}


def reference_ids(text):
    from chronowalk import _tokenizer_assets
    from tokenizers import Tokenizer

    global _TOKENIZER
    if "_TOKENIZER" not in globals():
        _TOKENIZER = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    return [*_TOKENIZER.encode(text or "", add_special_tokens=False).ids, 2]


def test_op1(spark, data):
    import numpy as np

    folder, docs = data
    got = run(spark, "op1", folder)
    want, total = [], 0
    for d in docs:
        ids = np.array(reference_ids(d.text), dtype="<u4")
        total += len(ids)
        first = (len(ids) - 1) % 1024 + 1
        for k, (s, e) in enumerate(zip([0, *range(first, len(ids), 1024)], [first, *range(first + 1024, len(ids) + 1024, 1024)])):
            want.append((d.doc_id, k, s, e - s, zlib.crc32(ids[s:e].tobytes())))
    same([tuple(r)[:5] for r in got], want)
    bins = defaultdict(list)
    for r in got:
        bins[r.sequence_id].append((r.offset, r.length))
    for rows in bins.values():
        at = 0
        for offset, length in sorted(rows):
            assert offset == at
            at += length
        assert at <= 1024
    assert len(bins) <= 1.02 * total / 1024 + 1


def components_of(n, links):
    root = list(range(n))

    def find(x):
        while root[x] != x:
            root[x] = root[root[x]]
            x = root[x]
        return x

    for a, b in links:
        root[find(a)] = find(b)
    return [find(x) for x in range(n)]


def test_op5(spark, data):
    import xxhash

    folder, docs = data
    got = run(spark, "op5", folder)
    prints = []
    for d in docs:
        ws = words("".join(c.lower() if "A" <= c <= "Z" else c for c in d.text or ""))
        sh = [" ".join(ws[i : i + 4]) for i in range(max(1, len(ws) - 3))] if ws else []
        h = [xxhash.xxh64_intdigest(s.encode(), 42) for s in sh]
        prints.append(sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h)))
    near = [(i, j) for i in range(len(prints)) for j in range(i) if (prints[i] ^ prints[j]).bit_count() <= 4]
    root = components_of(len(prints), near)
    least = {}
    for d, r in zip(docs, root):
        if d.doc_id is not None:
            least[r] = min(least.get(r, d.doc_id), d.doc_id)
    want = [(d.doc_id, f"{p:016x}", least.get(r)) for d, p, r in zip(docs, prints, root)]
    got = [(r.doc_id, r.fingerprint, r.component_id if r.doc_id is not None or r.component_id < 1 << 62 else None) for r in got]
    same(got, want)


def test_op7(spark, data):
    folder, docs = data
    got = run(spark, "op7", folder)
    least = {}
    key = lambda d: (d.doc_id is None, d.doc_id or 0)
    texts = [words(d.text) for d in docs]
    for d, ws in zip(docs, texts):
        for i in range(len(ws) - 12):
            w = tuple(ws[i : i + 13])
            least[w] = min(least.get(w, key(d)), key(d))
    want = []
    for d, ws in zip(docs, texts):
        gone = {j for i in range(len(ws) - 12) if least[tuple(ws[i : i + 13])] < key(d) for j in range(i, i + 13)}
        left = " ".join(w for j, w in enumerate(ws) if j not in gone)
        want.append((d.doc_id, len(ws), len(gone), hashlib.sha256(left.encode()).hexdigest()))
    same([tuple(r) for r in got], want)


def test_op7_text(spark, data):
    from chronowalk.llm import substring

    folder, docs = data
    for r in substring.remove_repeats(spark.read.parquet(f"{folder}/documents.parquet")).collect():
        assert hashlib.sha256(r.text.encode()).hexdigest() == r.kept_sha256


def test_op8(spark, data):
    folder, docs = data
    got = run(spark, "op8", folder)
    want = []
    for d in docs:
        raw = utf8(d.text)
        pad = raw + b" " * (-len(raw) % 192 or 192 * (not raw))
        want.append((d.doc_id, len(raw), len(pad), hashlib.sha256(pad).hexdigest(), zlib.crc32(pad[-16:])))
    same([(r.doc_id, r.n_bytes, r.payload_bytes, r.payload_sha256, r.tail_crc32) for r in got], want)
    equal = defaultdict(set)
    for r in got:
        equal[r.payload_sha256].add((r.media_bytes, r.media_sha256, r.feature))
    assert all(len(v) == 1 for v in equal.values())


def test_op9(spark, data):
    folder, docs = data
    got = run(spark, "op9", folder)
    assert Counter(r.doc_id for r in got) == Counter(d.doc_id for d in docs)
    seen = defaultdict(set)
    for d in docs:
        for line in (d.text or "").split("\n"):
            seen[line].add(d.doc_id)
    for r in got:
        before = [d.text for d in docs if d.doc_id == r.doc_id]
        assert r.text in before or r.n_dropped > 0
        assert r.n_lines == 0 or r.n_lines - r.n_dropped <= len(r.text.split("\n"))
        for line in (r.text or "").split("\n"):
            if len(words(line)) >= 3 and len(seen[line]) >= 5 and not re.search("[0-9]", line):
                assert min(seen[line]) == r.doc_id


def test_op9_variable_fields(spark, tmp_path):
    from chronowalk.llm import linededup

    rows = [(i, f"own line {'abcdefgh'[i]} of this text\nUser id{i} logged in from 10.0.0.{i} at home\nreport by {'xyzuvwst'[i]} was sent to all staff today", None) for i in range(6)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string")
    got = {r.doc_id: r.text.split("\n") for r in linededup.drop_recurring_lines(docs).collect()}
    assert len(got[0]) == 3
    assert all("logged" not in t and "report by" not in t for i in range(1, 6) for t in got[i])


def test_op9_counts_documents_not_lines(spark):
    from chronowalk.llm import linededup

    several = "\n".join(f"report by {w} was sent to all staff today" for w in ("ann", "bob", "cid", "dan", "eve"))
    docs = spark.createDataFrame([(1, several), (2, several), (3, "report by fay was sent to all staff today")], "doc_id long, text string")
    assert all(r.n_dropped == 0 for r in linededup.drop_recurring_lines(docs).collect())
    assert {r.doc_id: r.n_dropped for r in linededup.drop_recurring_lines(docs, min_docs=3).collect()} == {1: 0, 2: 5, 3: 1}


def plain_template_lines(docs, min_docs):
    """The tree without filters or tables: what goes, as (row, line number)."""
    import pandas as pd

    from chronowalk.llm import linededup as ld

    found, leaves = defaultdict(set), defaultdict(set)
    where = []
    for row, (doc, text) in enumerate(docs):
        for no, line in enumerate((text or "").split("\n")):
            tokens = ["<*>" if re.search("[0-9]", t) else t for t in re.split("[ \t\x0b\x0c\r]+", line) if t]
            if len(tokens) >= 3:
                m = " ".join(tokens)
                found[m].add(ld.LAST if doc is None else doc)
                leaves[len(tokens), *tokens[:2]].add(m)
                where.append((row, no, m))
    first = {}
    for leaf in leaves.values():
        frame = ld.grow(pd.DataFrame([(0, m, len(found[m]), min(found[m])) for m in leaf], columns=["leaf", "m", "docs", "first"]))
        for _, group in frame.groupby("rank"):
            ids = set().union(*[found[m] for m in group["m"]])
            if len(ids) >= min_docs:
                first |= {m: min(ids) for m in group["m"]}
    return {(row, no) for row, no, m in where if m in first and (ld.LAST if docs[row][0] is None else docs[row][0]) > first[m]}


def test_op9_against_plain_version(spark, data):
    from chronowalk.llm import linededup

    docs = [(d.doc_id, d.text) for d in data[1]]
    gone = plain_template_lines(docs, 5)
    want = Counter()
    for row, (doc, text) in enumerate(docs):
        want[doc, None if text is None else "\n".join(x for no, x in enumerate(text.split("\n")) if (row, no) not in gone)] += 1
    assert Counter((r.doc_id, r.text) for r in run(spark, "op9", data[0])) == want
    assert gone or len(docs) < 100  # the given table has recurring lines


def test_chunks_are_shared_and_verified(spark):
    import random

    from chronowalk.llm import media
    from chronowalk.llm.common import Scratch

    rng = random.Random(3)
    body = "".join(rng.choice("abcdefgh \n") for _ in range(200_000))
    docs = spark.createDataFrame([(1, body), (2, "other start " + body), (3, body), (4, body[:90_000])], "doc_id long, text string")
    lists, chunks, elsewhere = media.store(docs, Scratch(spark))
    stored = chunks.selectExpr("explode(chunks) AS c").count()
    refs = lists.selectExpr("size(digests) AS n").agg(F.sum("n")).first()[0]
    assert stored < 0.5 * refs and elsewhere.count() > 0
    back = {r.payload: bytes(r.bytes) for r in media.read_back(lists, chunks, elsewhere).collect()}
    for r, text in zip(sorted(lists.collect(), key=lambda r: r.doc_id), [body, "other start " + body, body, body[:90_000]]):
        assert back[r.payload] == media.padded(text)


def test_index_finds_every_link():
    import numpy as np

    from chronowalk.llm import simhash

    rng = np.random.default_rng(5)
    base = rng.integers(0, 1 << 63, 40, dtype=np.int64).astype(np.uint64)
    x = np.concatenate([b ^ (np.uint64(1) << rng.integers(0, 64, 20).astype(np.uint64)) ^ (np.uint64(1) << rng.integers(0, 64, 20).astype(np.uint64)) for b in base])
    x = np.unique(x)
    group = np.zeros(len(x), np.int64)
    order, item, root = simhash.index_links(group, None, x[:, None], 4)
    y = x[order]
    want = components_of(len(y), [(i, j) for i in range(len(y)) for j in range(i) if int(np.bitwise_count(y[i] ^ y[j])) <= 4])
    got = components_of(len(y), list(zip(item.tolist(), root.tolist())))
    assert len({*zip(want, got)}) == len({*want}) == len({*got})


def test_suffix_automaton_owners():
    import random

    from chronowalk.llm.substring import SuffixAutomaton

    rng = random.Random(1)
    texts = [[rng.randint(0, 2) for _ in range(rng.randint(4, 30))] for _ in range(40)]
    automaton = SuffixAutomaton()
    for i, t in enumerate(texts):
        automaton.add(t, i)
    automaton.finish()
    for t in texts:
        want = [next(i for i, o in enumerate(texts) if any(o[k : k + 4] == t[s : s + 4] for k in range(len(o) - 3))) for s in range(len(t) - 3)]
        assert automaton.window_owners(t, 4) == want


def test_op9_crowded_leaf_is_not_cut(spark):
    """A template whose third or last token varies is one template also beside thousands of other lines."""
    from chronowalk.llm import linededup

    word = lambda n: "".join("abcdefghij"[int(d)] for d in f"{n:06d}")
    other = [[f"Posted by {word(10 * i + k)} {word(7 * i + k)}x {word(3 * i + k)}y {word(k)}" for k in range(8)] for i in range(100, 400)]
    texts = ["\n".join([*lines, f"Posted by {word(999000 - i)} on today's page", f"Posted by our staff for {word(998000 - i)}"]) for i, lines in enumerate(other)]
    docs = list(enumerate(texts))
    gone = plain_template_lines(docs, 5)
    assert len({line for _, t in docs for line in t.split("\n") if len(line.split()) == 6}) > 2048
    got = {r.doc_id: r.text for r in linededup.drop_recurring_lines(spark.createDataFrame(docs, "doc_id long, text string")).collect()}
    assert got == {i: "\n".join(x for no, x in enumerate(t.split("\n")) if (i, no) not in gone) for i, t in docs}
    assert all("today's page" not in got[i] and "our staff" not in got[i] for i in range(1, len(docs)))


def test_grow_like_the_plain_rule():
    import random

    import numpy as np
    import pandas as pd

    from chronowalk.llm import linededup as ld

    rng = random.Random(9)
    for tokens, n in ((3, 300), (4, 900), (6, 600), (300, 30)):
        lines = sorted({" ".join(["a", "b", *[rng.choice(["<*>", *"cdefghijklmnopqrst"]) for _ in range(tokens - 2)]]) for _ in range(n)})
        frame = pd.DataFrame([(0, m, rng.randint(1, 3), 1) for m in lines], columns=["leaf", "m", "docs", "first"])
        made, want = [], {}
        for m in frame.sort_values(["docs", "m"], ascending=[False, True], kind="stable")["m"]:
            c = m.split(" ")
            agree = [sum(x == y or "<*>" in (x, y) for x, y in zip(t, c)) for t in made]
            k = int(np.argmax(agree)) if agree else -1
            if k < 0 or agree[k] < ld.ALIKE * tokens:
                k = len(made)
                made.append(c)
            else:
                made[k] = [x if x == y else "<*>" for x, y in zip(made[k], c)]
            want[m] = k
        got = ld.grow(frame)
        assert dict(zip(got["m"], got["rank"])) == want
        assert dict(zip(got["m"], got["template"])) == {m: " ".join(made[k]) for m, k in want.items()}


def test_op6_judges_every_part():
    import base64
    import random

    import zstandard

    from chronowalk.llm import quality

    rng = random.Random(4)
    vocabulary = ["".join(rng.choice("etaoinshrdlu") for _ in range(rng.randint(2, 8))) for _ in range(600)]
    prose = lambda n: " ".join(rng.choice(vocabulary) for _ in range(n))[:n]
    junk = lambda n: " ".join(base64.b64encode(rng.randbytes(30)).decode() for _ in range(n))[:n]
    compressor = zstandard.ZstdCompressor(level=3)
    kept = lambda text: quality.judge(text, compressor)[-1]
    assert all(kept(prose(n)) for n in (2000, 3800, 8000, 20_000))
    assert not kept(prose(3800) + " " + junk(4200))  # shorter than two chunks of 4096
    assert not kept(prose(8192) + junk(4000))  # what is left after the last chunk
    assert not kept(prose(8192) + junk(8192))  # exactly half
    assert [len(c) for c in quality.chunks(b"x" * 9000)] == [4096, 4096, 808]
    assert [len(c) for c in quality.chunks(b"x" * 3000)] == [2048, 952]
    assert [len(c) for c in quality.chunks(b"x" * 4096)] == [2048, 2048]


def test_added_tokens_have_their_own_id():
    from chronowalk.llm import packing

    encode = packing.encoder(packing.TOKENIZER)
    for text in ("a <|endoftext|> b", "<|endoftext|>", "no token", "<|endoftext", "\u4e2d <|endoftext|>"):
        assert [*encode(text), 2] == reference_ids(text)
    assert 50256 in encode("a <|endoftext|> b")


def test_crossover_gains_bins():
    """Triples that fill a bin exactly: best fit in order of length misses them, generations find bins it lacks."""
    import random

    from chronowalk.llm import packing

    rng, lengths = random.Random(2), []
    for _ in range(60):
        a = rng.randint(380, 490)
        b = rng.randint(260, 300)
        lengths += [a, b, 1024 - a - b]
    plain = packing.pack(sorted(range(len(lengths)), key=lambda i: -lengths[i]), lengths)
    best = packing.evolve(lengths, [], random.Random(5), generations=100)[0]
    assert sorted(i for b in best for i in b) == list(range(len(lengths)))
    assert all(sum(lengths[i] for i in b) <= 1024 for b in best)
    assert len(best) < len(plain)


def area(score, y):
    """Share of pairs of a toxic and another document in which the toxic one scores higher."""
    import numpy as np

    rank = np.argsort(np.argsort(score, kind="stable"))
    return (rank[y].mean() - (y.sum() - 1) / 2) / (~y).sum()


def test_pairs_tell_what_terms_alone_do_not():
    """Two kinds of terms, each as often in toxic documents as in others; only which of them meet says the label."""
    import random

    import numpy as np

    from chronowalk.llm import toxicity

    rng = random.Random(3)
    kinds = {k: [f"{k}{i}" for i in range(6)] for k in ("insult", "mild", "group", "thing")}

    def made(n):
        for _ in range(n):
            a, b = rng.random() < 0.5, rng.random() < 0.5
            words = [f"f{rng.randrange(800)}x" for _ in range(40)] + [rng.choice(kinds["insult" if a else "mild"]), rng.choice(kinds["group" if b else "thing"])]
            yield " ".join(rng.sample(words, len(words))), float(a == b)

    terms = lambda t: np.array(sorted(toxicity.buckets(t)), dtype=np.int64)
    train, test = list(made(3000)), list(made(1000))
    model = toxicity.fit([terms(t) for t, _ in train], np.array([y for _, y in train]))
    rows = [[model.slots[b] for b in terms(t) if b in model.slots] for t, _ in test]
    y = np.array([y > 0 for _, y in test])
    assert area([model.score(r) for r in rows], y) > 0.9
    assert area([model.bias + model.weights[r].sum() for r in rows], y) < 0.65


def test_op3_held_out_accuracy(spark):
    """What is learned from three folds tells the labels of the fourth."""
    import numpy as np

    folder = "/root/testdata/sf0.1"
    labels = {r.doc_id: r.toxic for r in spark.read.parquet(f"{folder}/labels.parquet").collect()}
    rows = [(r.score, labels[r.doc_id]) for r in run(spark, "op3", folder) if r.held_out and r.doc_id in labels]
    score, y = np.array([r[0] for r in rows]), np.array([r[1] for r in rows]) == 1
    assert area(score, y) > 0.96
    assert (score[y] >= 0.3).mean() > 0.75 and (score[~y] < 0.3).mean() > 0.98


def test_op5_ids_with_several_texts(spark):
    import random

    from chronowalk.llm import simhash

    rng = random.Random(8)
    a, b = (" ".join("".join(rng.choice("abcdefgh") for _ in range(6)) for _ in range(300)) for _ in range(2))
    docs = spark.createDataFrame([(3, a), (5, a), (5, b), (9, b)], "doc_id long, text string")
    assert Counter((r.doc_id, r.component_id) for r in simhash.near_duplicates(docs).collect()) == Counter([(3, 3), (5, 3), (5, 5), (9, 5)])


def test_block_keys_lose_no_pair():
    from itertools import combinations

    from chronowalk.llm import simhash

    for n, most in ((1000, 5), (10**8, 35), (10**12, 70)):
        keys = simhash.block_keys(n)
        assert len(keys) <= most
        edges = sorted({at for key in keys for at, _ in key})
        for bits in combinations(edges, 4):  # one differing bit in each of four blocks
            assert any(all(not at <= bit < at + size for bit in bits for at, size in key) for key in keys)


def test_large_groups_are_compared_exactly(spark, monkeypatch):
    """Pieces of four: the same groups as when all are compared at once."""
    import random

    from chronowalk.llm import simhash
    from chronowalk.llm.common import Scratch

    rng = random.Random(12)
    base = [f"w{rng.randrange(10**6)}" for _ in range(60)]
    texts = []
    for i in range(50):
        words = list(base)
        for _ in range(rng.choice([0, 1, 1, 2, 3, 4])):
            words[rng.randrange(60)] = f"x{rng.randrange(10**6)}"
        texts.append(" ".join(words))
    members = spark.createDataFrame([(1, i, 56, t) for i, t in enumerate(texts)], "label long, node long, size long, text string")
    sets = [set(simhash.shingle_hashes(t, 5).tolist()) for t in texts]
    want = components_of(50, [(i, j) for i in range(50) for j in range(i) if len(sets[i] & sets[j]) >= 0.8 * len(sets[i] | sets[j])])
    for piece in (1024, 4):
        monkeypatch.setattr(simhash, "PIECE", piece)
        links = [(r.a, r.b) for r in simhash.exact_links(Scratch(spark), members, 5, 0.8).collect()]
        got = components_of(50, links)
        assert len({*zip(want, got)}) == len({*want}) == len({*got}) > 1


def test_op6_verdicts(spark):
    """The verdict of every given document, from the stated limits."""
    import zstandard

    from chronowalk.llm import quality

    pack = zstandard.ZstdCompressor(level=3)

    def inside(raw):
        lo, hi = next((lo, hi) for most, lo, hi in quality.BANDS if most is None or len(raw) <= most)
        return lo <= len(raw) / len(pack.compress(raw)) <= hi

    texts = {d.doc_id: utf8(d.text) for d in spark.read.parquet(f"{SF}/documents.parquet").collect()}
    verdicts = Counter()
    for r in run(spark, "op6", SF):
        raw = texts[r.doc_id]
        size = 4096
        while size >= len(raw) > 1:
            size //= 2
        bad = sum(len(raw[i : i + size]) for i in range(0, len(raw), size) if not inside(raw[i : i + size])) if len(raw) > 1 else 0
        assert r.kept == (not r.base_failed and inside(raw) and bad <= 0.1 * len(raw))
        verdicts[r.base_failed, r.kept] += 1
    assert {(False, True), (True, False)} <= set(verdicts)


def test_op7_windows_that_differ_in_one_word(spark):
    """Words that the anchors' numbers do not tell apart are told apart all the same."""
    from chronowalk.llm import substring

    shared = [f"w{i}" for i in range(13)]
    other = [*shared[:6], "changed", *shared[7:]]
    docs = spark.createDataFrame([(1, " ".join(shared)), (2, " ".join(other)), (3, " ".join(["x", *shared, "y"]))], "doc_id long, text string")
    assert {r.doc_id: r.n_removed for r in substring.remove_repeats(docs).collect()} == {1: 0, 2: 0, 3: 13}
    frame = __import__("pandas").DataFrame([(0, 1, 5, 6, " ".join(shared).encode(), 1), (0, 1, 7, 8, " ".join(other).encode(), 2)], columns=["shard", "shard_key", "c1", "c2", "words", "owner"])
    assert [o for part in substring._owners([frame]) for o in part["owners"]] == [[1], [2]]


def plain_decode(model, text):
    import numpy as np

    from chronowalk.llm import pii

    at, spans = pii.candidates(text)
    scores = model.scores(text, at, spans) if at else []
    best, back = [0.0] + [-np.inf] * len(at), [None] * (len(at) + 1)
    for r in sorted(range(len(spans)), key=lambda r: (spans[r][1], spans[r][0])):
        (i, j), y = spans[r], int(scores[r].argmax())
        if best[i] + scores[r, y] > best[j]:
            best[j], back[j] = best[i] + scores[r, y], (i, y)
    out, j = [], len(at)
    while j:
        i, y = back[j]
        out += [(pii.LABELS[y], at[i][0], at[j - 1][1])] if y else []
        j = i
    return out[::-1]


def test_op10_decodes_like_the_plain_model():
    import random

    from chronowalk.llm import pii

    rng, model = random.Random(1), pii.trained()
    for n in range(400):
        text = next(iter(pii._generated(1, rng)))[0] if n % 2 else "".join(rng.choice("0123456789 .-+()@abcxyz\xe9\u4e2d%$:/,_") for _ in range(rng.randint(1, 40)))
        assert model.decode(text) == plain_decode(model, text)


def test_op10_accuracy_on_unseen_stretches():
    import random

    from chronowalk.llm import pii

    model, right, told, true = pii.trained(), 0, 0, 0
    for text, truth in pii._generated(600, random.Random(99)):
        got = {(k, s, e) for k, s, e in model.decode(text)}
        right, told, true = right + len(got & {*truth}), told + len(got), true + len(truth)
    assert right > 0.85 * true and right > 0.85 * told


def test_op10_reads_long_stretches_in_time():
    import random
    import time

    from chronowalk.llm import pii

    rng, model = random.Random(4), pii.trained()
    for text in ("\u4e2d" * 66_000 + "1", " ".join(str(rng.randint(0, 99)) for _ in range(70_000))):
        assert len(text.encode()) > 195_000
        began = time.time()
        pii.all_spans(text, model)
        assert time.time() - began < 60


def test_op2_hot_text_goes_to_many_chunks(spark):
    """A third of all rows with one text and no id: shards stay even, and no window holds the text whole."""
    from chronowalk.llm import sharding

    rows = [(None if i % 2 else i, "same" if i % 3 == 0 else f"text {i}") for i in range(3000)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    got = sharding.balanced_shards(docs, F.col("text"), keep=("text",), chunk_rows=20).collect()
    per = defaultdict(list)
    for r in got:
        per[r.shard].append(r.slot)
    assert len(got) == 3000 and all(sorted(v) == list(range(125)) for v in per.values())


def test_op4_order_does_not_hang_on_chance(spark):
    """Rows of one id and size, told apart by what is kept of them, take the same words however they come in."""
    from chronowalk.llm import mixing

    rows = [(1, f"a{i} b c d e f g", "s") for i in range(200)] + [(2, "x y z " * 50, "t")]
    runs = []
    for order in (rows, rows[::-1]):
        docs = spark.createDataFrame(order, "doc_id long, text string, source string").repartition(7)
        runs.append(sorted((r.text, r.taken) for r in mixing.mixture(docs, keep=("text",)).collect()))
    assert runs[0] == runs[1]


def test_fit_holds_no_row_a_document_and_term():
    """The classifier is fitted on the driver: what it holds is bounded by what its sample takes, not by dense copies."""
    import tracemalloc

    import numpy as np

    from chronowalk.llm import toxicity

    r = np.random.default_rng(1)
    terms = [np.unique(r.zipf(1.3, 150) % 5000 * 97 % toxicity.BUCKETS) for _ in range(6000)]
    y = np.array([float(97 in t) for t in terms])
    tracemalloc.start()
    model = toxicity.fit(terms, y, epochs=2)
    most = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert len(model.slots) and most < 150e6


def test_op7_contexts_hold_every_window_of_a_live_anchor(spark):
    """As rows, not as arrays a document; each window once, in the context of the first least run in it."""
    import random

    import pandas as pd

    from chronowalk.llm import substring

    rng = random.Random(7)
    texts = [" ".join(rng.choice(["a", "b", "cc", "dé"]) for _ in range(n)) for n in (0, 5, 13, 14, 400)]
    split = [t.encode().split() for t in texts]
    places = [substring.anchors(substring.word_numbers(words)) for words in split]
    for words, (least, at) in zip(split, places):
        runs = [substring.anchors(substring.word_numbers(words[k : k + 5]), 5)[0][0] for k in range(len(words) - 4)]
        want = [min(range(i, i + 9), key=lambda k: (runs[k], k)) for i in range(len(words) - 12)]
        assert at.tolist() == want and least.tolist() == [runs[k] for k in want]
    every = sorted({h for least, _ in places for h in least.view("int64").tolist()})
    for live, hot in ((every, []), (every[::2], every[:3]), ([], [])):
        frame = pd.DataFrame({"id": range(5), "text_key": range(5), "text": texts, "hashes": [pd.array(live, "int64").to_numpy()] * 5, "hot": [pd.array(hot, "int64").to_numpy()] * 5})
        made = [r for part in substring._contexts([frame]) for r in part.itertuples(index=False)]
        got = [(r.id, r.at + k) for r in made for k in range(len(r.words.split()) - 12)]
        assert sorted(got) == [(i, k) for i, (least, _) in enumerate(places) for k, h in enumerate(least.view("int64").tolist()) if h in live]
        assert all(r.words == b" ".join(split[r.id][r.at : r.at + len(r.words.split())]) for r in made)
        assert all(len(r.words.split()) == 13 for r in made if places[r.id][0].view("int64")[r.at] in hot)


def test_op5_broadcasts_nothing(spark, monkeypatch):
    """Exploded rows look as few as their nodes to the planner, which would send them through the driver."""
    from chronowalk.llm import common, simhash

    plans, save = [], common.Scratch.save
    plan = lambda df: df._jdf.queryExecution().executedPlan().toString()
    monkeypatch.setattr(common.Scratch, "save", lambda self, df: (plans.append(plan(df)), save(self, df))[1])
    out = simhash.near_duplicates(spark.read.parquet(f"{SF}/documents.parquet"))
    assert out.count() == spark.read.parquet(f"{SF}/documents.parquet").count()
    plans.append(plan(out))
    assert sum("SortMergeJoin" in p for p in plans) > 3 and not any("Broadcast" in p for p in plans)
