"""Personal data by a semi-Markov conditional random field over whole candidate spans.

Plain patterns give the base spans (email, ip, card, phone). Beside them, stretches of tokens that hold a digit or an
at sign are split into atoms; a segment model scores every span of up to MAX_ATOMS atoms by features of the whole span,
and bounded dynamic programming picks boundaries and types together. Its spans that touch no base span are added. The
model is trained on generated stretches (fixed seed), by exact likelihood. Nulls are empty texts without spans; texts
of any length are read whole, stretch by stretch; repeated rows give equal spans; an empty table an empty result. Other
columns are read only if named in ``keep``.
"""

from __future__ import annotations

import hashlib
import random
import re
from bisect import bisect_left
from functools import lru_cache
from itertools import accumulate

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

KINDS = ("email", "ip", "card", "phone")
LABELS = ("O", "email", "ip", "card", "phone", "secret")
MAX_ATOMS = 24
#: Most signatures whose score a worker remembers.
KNOWN = 200_000
HEX_CHARS = frozenset("0123456789abcdefABCDEF")
KEY_CHARS = frozenset("0123456789abcdefghijklmnopqrstuvwxyzABCDEFGHIJKLMNOPQRSTUVWXYZ_-")

EMAIL_CHAR = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")
EMAIL_RE = re.compile(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+")
IP_RE = re.compile(r"(?<![0-9])[0-9]++(\.[0-9]++)(\.[0-9]++)(\.[0-9]++)")
CARD_RE = re.compile(r"[0-9](?:[\x20-]?[0-9])+")
PHONE_RE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")
DIGIT_RE = re.compile(r"[0-9]")
#: Begins where a token begins and gives nothing back, so it reads a text once.
STRETCH_RE = re.compile(r"(?<!\S)[^\s0-9@]*+[0-9@]\S*+(?: [^\s0-9@]*+[0-9@]\S*+)*+")
ATOM_RE = re.compile(r"[0-9]+|[A-Za-z]+|[^0-9A-Za-z]")


def luhn(digits: str) -> bool:
    total = 0
    for i, c in enumerate(reversed(digits)):
        d = ord(c) - 48
        if i % 2:
            d = d * 2 - 9 * (d > 4)
        total += d
    return total % 10 == 0


def _emails(text: str):
    """Same matches as searching EMAIL_RE from the left, without scanning every word: a match needs an at sign, and
    starts where the run of name characters before it starts."""
    last, at = 0, text.find("@")
    while at >= 0:
        start = at
        while start > last and text[start - 1] in EMAIL_CHAR:
            start -= 1
        if start < at and (m := EMAIL_RE.match(text, start)):
            last = m.end()
            yield start, last
            at = text.find("@", last)
        else:
            last = max(last, start)
            at = text.find("@", at + 1)


def base_spans(text: str) -> list[tuple[str, int, int]]:
    """Base spans by kind as listed, then start."""
    out = [("email", s, e) for s, e in _emails(text)] if "@" in text else []
    if DIGIT_RE.search(text):
        out += [("ip", *m.span()) for m in IP_RE.finditer(text) if all(len(p.lstrip("0")) < 4 and int(p.lstrip("0") or 0) <= 255 for p in m[0].split("."))]
        for m in CARD_RE.finditer(text):
            digits = m[0].replace(" ", "").replace("-", "")
            if 13 <= len(digits) <= 19 and luhn(digits):
                out.append(("card", *m.span()))
        if "+" in text:
            out += [("phone", *m.span()) for m in PHONE_RE.finditer(text) if 9 <= sum("0" <= c <= "9" for c in m[0]) <= 15]
    return out


def features(span: str, before: str, after: str) -> list[str]:
    """Features of a whole span; they see all of it, which a tag for each atom could not."""
    digits = re.sub(r"[^0-9]", "", span)
    letters = sum(c.isalpha() for c in span)
    shape = re.sub(r"[A-Za-z]+", "a", re.sub(r"[0-9]+", "9", span))
    groups = [len(x) for x in re.findall(r"[0-9]+", span)]
    hexlike = re.fullmatch(r"[0-9a-fA-F]{24,}", span) is not None
    out = [
        "any",
        f"digits={min(len(digits), 20)}",
        f"letters={min(letters, 3)}",
        f"shape={shape[:12]}",
        f"groups={'-'.join(map(str, groups[:6]))}",
        f"edge={span[0] if not span[0].isalnum() else 'w'}{span[-1] if not span[-1].isalnum() else 'w'}",
        f"out={before if before and not before.isalnum() else 'w' if before else '^'}{after if after and not after.isalnum() else 'w' if after else '$'}",
    ]
    if "@" in span:
        out.append(f"at={len(re.findall('@', span))}{'.' in span.split('@')[-1]}{span[0].isalnum()}{span[-1].isalnum()}")
    if 13 <= len(digits) <= 19:
        out.append(f"luhn={luhn(digits)}{letters > 0}")
    if shape == "9.9.9.9":
        out.append(f"octets={all(int(x) <= 255 for x in span.split('.'))}")
    if len(span) >= 24 and not (set(span) - KEY_CHARS):
        out += [f"hex={hexlike}", f"mixed={bool(digits) and letters > 0}"]
    return out


def atoms(text: str) -> list[tuple[int, int]]:
    """Atoms; runs that mix letters and digits without a break, as keys do, stay one atom."""
    out: list[tuple[int, int]] = []
    for m in ATOM_RE.finditer(text):
        if out and m[0].isalnum() and out[-1][1] == m.start() and text[m.start() - 1].isascii() and text[m.start() - 1].isalnum():
            out[-1] = (out[-1][0], m.end())
        else:
            out.append(m.span())
    return out


def candidates(text: str) -> tuple[list[tuple[int, int]], list[tuple[int, int]]]:
    """Atoms of a stretch, and its spans (first atom, one past the last): single atoms, and bounded spans with a digit
    or an at sign that start and end on something other than a space."""
    at = atoms(text)
    spans = []
    for i in range(len(at)):
        for j in range(i + 1, min(len(at), i + MAX_ATOMS) + 1):
            s = text[at[i][0] : at[j - 1][1]]
            if j == i + 1 or not s[0].isspace() and not s[-1].isspace() and ("@" in s or DIGIT_RE.search(s)):
                spans.append((i, j))
    return at, spans


class SegmentModel:
    def __init__(self, ids: dict[str, int], weights: np.ndarray):
        self.ids, self.weights = ids, weights
        self.known: dict = {}

    def scores(self, text: str, at, spans) -> np.ndarray:
        out = np.empty((len(spans), len(LABELS)))
        for r, (i, j) in enumerate(spans):
            a, b = at[i][0], at[j - 1][1]
            known = [self.ids[f] for f in features(text[a:b], text[a - 1 : a], text[b : b + 1]) if f in self.ids]
            out[r] = self.weights[known].sum(0)
            if j > i + 1:
                out[r, 0] = -np.inf  # what is outside is single atoms
        return out

    def decode(self, text: str) -> list[tuple[str, int, int]]:
        """The best segmentation, from the left: a place holds the best score up to it, a span of at most MAX_ATOMS atoms
        leads from one place to another. What a span scores is told by a signature of its features, which grows with it,
        so a stretch of any length is read in time and memory that grow with its length alone."""
        at = atoms(text)
        n = len(at)
        parts = [text[s:e] for s, e in at]
        digits, letters = [sum("0" <= c <= "9" for c in p) for p in parts], [sum(map(str.isalpha, p)) for p in parts]
        shapes = [re.sub(r"[A-Za-z]+", "a", re.sub(r"[0-9]+", "9", p)) for p in parts]
        numbers = [re.findall(r"[0-9]+", p) for p in parts]
        groups = [[len(x) for x in p] for p in numbers]
        numbers = ["".join(p) for p in numbers]
        keyed, hexed = [not (set(p) - KEY_CHARS) for p in parts], [not (set(p) - HEX_CHARS) for p in parts]
        space = [p.isspace() for p in parts]
        mark = [0] * n  # the next atom with a digit or an at sign
        for i in range(n - 1, -1, -1):
            mark[i] = i if digits[i] or "@" in parts[i] else mark[i + 1] if i + 1 < n else n
        best, back = [-np.inf] * (n + 1), [None] * (n + 1)
        best[0] = 0.0
        for i in range(n):
            a = at[i][0]
            before, so_far = text[a - 1 : a], best[i]
            d = c = 0
            shape, lengths, signs, dot, number, key_like, hex_like = "", [], 0, False, "", True, True
            for j in range(i + 1, min(n, i + MAX_ATOMS) + 1):
                k = j - 1
                d, c = d + digits[k], c + letters[k]
                shape += shapes[k] if len(shape) < 12 else ""
                if len(lengths) < 6:
                    lengths += groups[k]
                if parts[k] == "@":
                    signs, dot = signs + 1, False
                elif parts[k] == ".":
                    dot = True
                if d < 20:
                    number += numbers[k]
                key_like, hex_like = key_like and keyed[k], hex_like and hexed[k]
                if j > i + 1:
                    if space[i] or mark[i] >= n or mark[i] - i >= MAX_ATOMS:
                        break
                    if space[k] or mark[i] >= j:
                        continue
                b = at[k][1]
                first, last = text[a], text[b - 1]
                key = (d if d < 20 else 20, c if c < 3 else 3, shape[:12], tuple(lengths[:6]), "w" if first.isalnum() else first, "w" if last.isalnum() else last, "w" if before.isalnum() else before, "w" if (after := text[b : b + 1]).isalnum() else after, j == i + 1)
                # what tells spans apart beyond that, where a feature looks at it
                more = (signs, dot) if signs else None
                more = (more, luhn(number)) if 13 <= d <= 19 else more
                more = (more, hex_like) if key_like and b - a >= 24 else more
                more = (more, text[a:b]) if shape == "9.9.9.9" else more
                got = self.known.get((key, more))
                if got is None:
                    got = self._score(key, more, text[a:b], before, after, j == i + 1)
                score, y = got
                if so_far + score > best[j]:
                    best[j], back[j] = so_far + score, (i, y)
        out, j = [], n
        while j > 0:
            i, y = back[j]
            if y:
                out.append((LABELS[y], at[i][0], at[j - 1][1]))
            j = i
        return out[::-1]

    def _score(self, key, more, span: str, before: str, after: str, single: bool) -> tuple[float, int]:
        """Best score and label of a span; spans of one signature have the same features."""
        if len(self.known) >= KNOWN:
            self.known.clear()
        scores = self.weights[[self.ids[f] for f in features(span, before, after) if f in self.ids]].sum(0)
        if not single:
            scores[0] = -np.inf  # what is outside is single atoms
        y = int(scores.argmax())
        self.known[key, more] = found = (float(scores[y]), y)
        return found


def _generated(n: int, rng: random.Random):
    """Training stretches with their true spans: personal data in many forms, and numbers that are none."""
    d = lambda k: "".join(rng.choice("0123456789") for _ in range(k))
    word = lambda: "".join(rng.choice("abcdefghijklmnoprstuvw") for _ in range(rng.randint(2, 8)))

    def card():
        body = d(15)
        whole = next(body + c for c in "0123456789" if luhn(body + c))
        sep = rng.choice(["", "", ".", "/", "_"])
        return sep.join(whole[k : k + 4] for k in range(0, 16, 4))

    makers = {
        "email": lambda: rng.choice([f"{word()}.{word()}@{word()}.com", f"{word()}{d(2)}@mail{d(1)}.{word()}.com", f"{d(2)}@{word()}.org", f"{word()}@{word()}"]),
        "ip": lambda: ".".join(str(rng.randint(0, 255)) for _ in range(4)),
        "card": card,
        "phone": lambda: rng.choice([f"+{d(1)} ({d(3)}) {d(3)}-{d(4)}", f"({d(3)}) {d(3)}-{d(4)}", f"+{d(2)} {d(3)} {d(4)} {d(3)}", f"{d(3)}-{d(3)}-{d(4)}", f"00{d(2)}-{d(3)}-{d(6)}"]),
        "secret": lambda: "".join(rng.choice("0123456789abcdef") for _ in range(rng.choice([32, 40, 64]))),
        "O": lambda: rng.choice([d(1), d(2), d(4), f"{d(1)}.{d(1)}", f"20{d(2)}-{d(2)}-{d(2)}", f"{d(2)}:{d(2)}", f"${d(3)}.{d(2)}", f"v{d(1)}.{d(1)}.{d(2)}", f"{word()}{d(2)}", d(8), f"{d(3)},{d(3)}", f"{d(2)}%", f"@{word()}", f"#{d(3)}", f"{d(16)}x", f"{d(3)}-{d(2)}"]),
    }
    for _ in range(n):
        text, truth = "", []
        for _ in range(rng.choice([1, 1, 1, 2])):
            kind = rng.choice([*makers, "O"])
            s = makers[kind]()
            text += " " * bool(text) + rng.choice(["", "", "", '"', "(", "="])
            if kind != "O":
                truth.append((kind, len(text), len(text) + len(s)))
            text += s + rng.choice(["", "", "", ".", ",", '"', ")", ";"])
        yield text, truth


@lru_cache(maxsize=1)
def trained(n: int = 500, epochs: int = 30, seed: int = 17) -> SegmentModel:
    """Maximum likelihood by forward and backward sums over all segmentations."""
    data, ids = [], {}
    for text, truth in _generated(n, random.Random(seed)):
        at, spans = candidates(text)
        index = {s: r for r, s in enumerate(spans)}
        starts, ends = {a: i for i, (a, _) in enumerate(at)}, {b: i + 1 for i, (_, b) in enumerate(at)}
        gold, done = [], 0
        for kind, s, e in truth:
            if (key := (starts.get(s, -1), ends.get(e, -1))) not in index:
                break
            gold += [(index[(i, i + 1)], 0) for i in range(done, key[0])] + [(index[key], LABELS.index(kind))]
            done = key[1]
        else:
            gold += [(index[(i, i + 1)], 0) for i in range(done, len(at))]
            rows = [[ids.setdefault(f, len(ids)) for f in features(text[at[i][0] : at[j - 1][1]], text[at[i][0] - 1 : at[i][0]] if at[i][0] else "", text[at[j - 1][1] : at[j - 1][1] + 1])] for i, j in spans]
            data.append((len(at), spans, rows, gold))
    flat = [(np.repeat(np.arange(len(rows)), [len(x) for x in rows]), np.concatenate([np.array(x) for x in rows])) for _, _, rows, _ in data]
    w, square = np.zeros((len(ids), len(LABELS))), np.full((len(ids), len(LABELS)), 1e-6)
    for _ in range(epochs):
        grad = 0.002 * w * len(data)
        for (size, spans, rows, gold), (row, feat) in zip(data, flat):
            scores = np.zeros((len(rows), len(LABELS)))
            np.add.at(scores, row, w[feat])
            scores[[r for r, (i, j) in enumerate(spans) if j > i + 1], 0] = -np.inf
            top = scores.max(1)
            total = top + np.log(np.exp(scores - top[:, None]).sum(1))
            fwd, bwd = np.full(size + 1, -np.inf), np.full(size + 1, -np.inf)
            fwd[0] = bwd[size] = 0.0
            for r in sorted(range(len(spans)), key=lambda r: spans[r][1]):
                fwd[spans[r][1]] = np.logaddexp(fwd[spans[r][1]], fwd[spans[r][0]] + total[r])
            for r in sorted(range(len(spans)), key=lambda r: -spans[r][0]):
                bwd[spans[r][0]] = np.logaddexp(bwd[spans[r][0]], bwd[spans[r][1]] + total[r])
            i, j = np.array(spans).T
            p = np.exp(scores + (fwd[i] + bwd[j] - fwd[size])[:, None])
            for r, y in gold:
                p[r, y] -= 1.0
            np.add.at(grad, feat, p[row])
        square += grad**2
        w -= 0.5 * grad / np.sqrt(square)
    return SegmentModel(ids, w)


def all_spans(text: str, model: SegmentModel, base=None) -> list[tuple[str, int, int]]:
    """Base spans, then the model's that touch none of them, by kind as listed, then start."""
    base = base_spans(text) if base is None else base
    out = list(base)
    taken = sorted((s, e) for _, s, e in base)
    starts, reach = [s for s, _ in taken], list(accumulate((e for _, e in taken), max))
    if "@" in text or DIGIT_RE.search(text):
        for m in STRETCH_RE.finditer(text):
            for kind, s, e in model.decode(m[0]):
                s, e = s + m.start(), e + m.start()
                k = bisect_left(starts, e)
                if not k or reach[k - 1] <= s:
                    out.append((kind, s, e))
    order = (*KINDS, "secret")
    return sorted(out, key=lambda x: (order.index(x[0]), x[1], x[2]))


RESULT = "base array<struct<kind:string,start:int,end:int>>, spans array<struct<kind:string,start:int,end:int>>"


def find_spans(docs: DataFrame, keep=("doc_id",)) -> DataFrame:
    """The columns ``keep``, ``base`` and ``spans``: arrays of kind, start and end in code points, end exclusive."""
    model = trained()

    @F.pandas_udf(RESULT)
    def spans(texts: pd.Series) -> pd.DataFrame:
        found = []
        for text in texts:
            base = base_spans(text := text or "")
            found.append((base, all_spans(text, model, base)))
        as_rows = lambda xs: [{"kind": k, "start": s, "end": e} for k, s, e in xs]
        return pd.DataFrame({"base": [as_rows(b) for b, _ in found], "spans": [as_rows(s) for _, s in found]})

    return docs.select(*keep, spans(F.col("text")).alias("found")).select(*keep, "found.*")


def joined(spans: str) -> F.Column:
    return F.array_join(F.transform(F.col(spans), lambda x: F.concat_ws(":", x["kind"], x["start"], x["end"])), ",")


def masked(text: str, spans: list[tuple[str, int, int]]) -> str:
    """The text with every span replaced by its kind."""
    out, upto = [], 0
    for kind, s, e in sorted(spans, key=lambda x: x[1:]):
        if s >= upto:
            out += [text[upto:s], f"<{kind}>"]
            upto = e
    return "".join([*out, text[upto:]])


def sha(text: str) -> str:
    return hashlib.sha256(text.encode()).hexdigest()
