"""Personal data by rules and a character-level bidirectional LSTM with CRF transitions.

Rules give the base spans, exactly.  The network, trained here in numpy from labelled
spans (synthetic sentences, and a bounded sample of the corpus labelled by the rules),
adds spans that the rules' patterns miss: addresses with blanks round the at sign, phone
numbers without a country code.  Texts are read in overlapping windows; the emissions
of a character are averaged over its windows and one Viterbi pass runs over each
stretch of adjoining windows, so the cut into windows leaves no trace.

A span must hold a digit or an at sign.  A window without either can hold no span, so it
is not run through the network: the result is the same, at a small part of the cost.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator
from dataclasses import dataclass
from functools import cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import text_or_empty

KINDS = ("email", "ip", "card", "phone")
#: The rules' patterns.
_AT_HOST = re.compile(r"@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+")
_IP = re.compile(r"(?<![0-9])[0-9]++(\.[0-9]++)(\.[0-9]++)(\.[0-9]++)")
_CARD = re.compile(r"[0-9]([\x20-]?[0-9])+")
_PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")
_LOCAL_END = re.compile(r"[A-Za-z0-9._%+-]*\Z")
_TRIGGER = re.compile(r"[0-9@]")
_NOT_LOCAL = re.compile(r"[^A-Za-z0-9._%+-]")


def _luhn(digits: str) -> bool:
    total = 0
    for k, c in enumerate(reversed(digits)):
        d = ord(c) - 48
        total += d if k % 2 == 0 else (2 * d - 9 if d > 4 else 2 * d)
    return total % 10 == 0


def _emails(text: str) -> Iterator[tuple[int, int]]:
    """Left to right by at signs: the run of local-part characters before each, not before the last span's end."""
    end = 0
    at = text.find("@")
    while at >= 0:
        start = at
        while start > end and not _NOT_LOCAL.match(text[start - 1]):
            start -= 1
        if start < at and (m := _AT_HOST.match(text, at)):
            yield start, m.end()
            end = m.end()
            at = text.find("@", end)
        else:
            end = max(end, at + 1) if start == at else end
            at = text.find("@", at + 1)


def base_spans(text: str) -> list[tuple[str, int, int]]:
    """Rule spans (kind, start, end) in kind order, then by start; code points, end exclusive."""
    out: list[tuple[str, int, int]] = []
    if "@" in text:
        out += [("email", a, b) for a, b in _emails(text)]
    if not _TRIGGER.search(text):
        return out
    for m in _IP.finditer(text):
        if all(len(x.lstrip("0")) <= 3 and int(x.lstrip("0") or "0") <= 255 for x in m[0].split(".")):
            out.append(("ip", *m.span()))
    for m in _CARD.finditer(text):
        digits = m[0].replace(" ", "").replace("-", "")
        if 16 <= len(digits) <= 19 and _luhn(digits):
            out.append(("card", *m.span()))
    for m in _PHONE.finditer(text):
        if 8 <= sum("0" <= c <= "9" for c in m[0]) <= 15:
            out.append(("phone", *m.span()))
    return out


# ---- the network -------------------------------------------------------------

WINDOW, STRIDE = 96, 48
EMBED, HIDDEN, LABELS = 10, 16, 1 + len(KINDS)
#: Bounds of training: windows from the corpus, synthetic windows, passes.
SAMPLE_TEXTS, SYNTHETIC, PASSES, BATCH = 200, 900, 9, 64
_ALPHABET = {c: k + 5 for k, c in enumerate("@.+-()_%, :;/\n[]=\"'|")}
SYMBOLS = 5 + len(_ALPHABET)


def symbols_of(text: str) -> np.ndarray:
    """Character classes: 0 other, 1 lower, 2 upper, 3 digit, 4 padding, then single marks."""
    table = _table()
    codes = np.frombuffer(text.encode("utf-32-le", "surrogatepass"), np.uint32)
    return np.where(codes < 128, table[np.minimum(codes, 127)], 1)


@cache
def _table() -> np.ndarray:
    t = np.zeros(128, np.int64)
    t[97:123], t[65:91], t[48:58] = 1, 2, 3
    for c, k in _ALPHABET.items():
        t[ord(c)] = k
    return t


def _sigmoid(x: np.ndarray) -> np.ndarray:
    return 1 / (1 + np.exp(-np.clip(x, -30, 30)))


@dataclass
class Tagger:
    """Parameters by name; index 0 of the leading axis of the LSTM weights is left to right."""

    p: dict[str, np.ndarray]

    @classmethod
    def fresh(cls, seed: int = 7) -> Tagger:
        r = np.random.default_rng(seed)
        n = lambda *s: r.normal(0, 0.25, s)
        b = np.zeros((2, 4 * HIDDEN))
        b[:, HIDDEN : 2 * HIDDEN] = 1
        return cls({"embed": n(SYMBOLS, EMBED), "wx": n(2, EMBED, 4 * HIDDEN), "wh": n(2, HIDDEN, 4 * HIDDEN), "b": b, "out": n(2 * HIDDEN, LABELS), "bias": np.zeros(LABELS), "move": np.zeros((LABELS, LABELS))})

    def emissions(self, x: np.ndarray, keep: bool = False):
        """(B, T, LABELS) scores of symbol rows x (B, T)."""
        p, (n, t) = self.p, x.shape
        e = p["embed"][x]
        h = np.zeros((2, n, t, HIDDEN), e.dtype)
        traces = []
        for d in (0, 1):
            pre = e @ p["wx"][d] + p["b"][d]
            hs, c = np.zeros((n, HIDDEN), e.dtype), np.zeros((n, HIDDEN), e.dtype)
            trace = []
            for k in range(t) if d == 0 else range(t - 1, -1, -1):
                z = pre[:, k] + hs @ p["wh"][d]
                g = _sigmoid(z[:, : 3 * HIDDEN])
                i, f, o = g[:, :HIDDEN], g[:, HIDDEN : 2 * HIDDEN], g[:, 2 * HIDDEN :]
                u = np.tanh(z[:, 3 * HIDDEN :])
                before, prev = c, hs
                c = f * c + i * u
                tc = np.tanh(c)
                hs = o * tc
                h[d, :, k] = hs
                if keep:
                    trace.append((k, i, f, o, u, before, tc, prev))
            traces.append(trace)
        both = np.concatenate([h[0], h[1]], 2)
        s = both @ p["out"] + p["bias"]
        return (s, e, both, traces) if keep else s

    def gradient(self, x: np.ndarray, y: np.ndarray) -> tuple[float, dict[str, np.ndarray]]:
        """Mean negative log-likelihood of label rows y and its gradient."""
        p, (n, t) = self.p, x.shape
        s, e, both, traces = self.emissions(x, keep=True)
        move = p["move"]
        fwd, bwd = np.zeros_like(s), np.zeros_like(s)
        fwd[:, 0] = s[:, 0]
        for k in range(1, t):
            v = fwd[:, k - 1][:, :, None] + move
            m = v.max(1)
            fwd[:, k] = s[:, k] + m + np.log(np.exp(v - m[:, None]).sum(1))
        for k in range(t - 2, -1, -1):
            v = move + (s[:, k + 1] + bwd[:, k + 1])[:, None, :]
            m = v.max(2)
            bwd[:, k] = m + np.log(np.exp(v - m[:, :, None]).sum(2))
        m = fwd[:, -1].max(1)
        logz = m + np.log(np.exp(fwd[:, -1] - m[:, None]).sum(1))
        rows = np.arange(n)[:, None]
        gold = s[rows, np.arange(t), y].sum(1) + move[y[:, :-1], y[:, 1:]].sum(1)
        ds = np.exp(fwd + bwd - logz[:, None, None])
        np.subtract.at(ds, (rows, np.arange(t), y), 1)
        pair = np.exp(fwd[:, :-1, :, None] + move + (s[:, 1:] + bwd[:, 1:])[:, :, None, :] - logz[:, None, None, None]).sum((0, 1))
        np.subtract.at(pair, (y[:, :-1], y[:, 1:]), 1)
        g = {"move": pair, "out": np.einsum("bth,btl->hl", both, ds), "bias": ds.sum((0, 1)), "wx": np.zeros_like(p["wx"]), "wh": np.zeros_like(p["wh"]), "b": np.zeros_like(p["b"]), "embed": np.zeros_like(p["embed"])}
        dboth = ds @ p["out"].T
        de = np.zeros_like(e)
        for d in (0, 1):
            dh, dc = np.zeros((n, HIDDEN)), np.zeros((n, HIDDEN))
            for k, i, f, o, u, before, tc, prev in reversed(traces[d]):
                dh = dh + dboth[:, k, d * HIDDEN : (d + 1) * HIDDEN]
                dc = dc + dh * o * (1 - tc * tc)
                dz = np.concatenate([dc * u * i * (1 - i), dc * before * f * (1 - f), dh * tc * o * (1 - o), dc * i * (1 - u * u)], 1)
                g["wh"][d] += prev.T @ dz
                g["wx"][d] += e[:, k].T @ dz
                g["b"][d] += dz.sum(0)
                de[:, k] += dz @ p["wx"][d].T
                dh, dc = dz @ p["wh"][d].T, dc * f
        np.add.at(g["embed"], x, de)
        return float((logz - gold).mean()), {k: v / n for k, v in g.items()}

    def viterbi(self, s: np.ndarray) -> np.ndarray:
        """Best labels of emission rows (B, T, LABELS)."""
        n, t, _ = s.shape
        back = np.zeros((n, t, LABELS), np.int8)
        v = s[:, 0]
        for k in range(1, t):
            all_v = v[:, :, None] + self.p["move"]
            back[:, k] = all_v.argmax(1)
            v = all_v.max(1) + s[:, k]
        y = np.zeros((n, t), np.int64)
        y[:, -1] = v.argmax(1)
        for k in range(t - 1, 0, -1):
            y[:, k - 1] = back[np.arange(n), k, y[:, k]]
        return y


def fit(examples: list[tuple[str, list[tuple[str, int, int]]]], seed: int = 7, passes: int = PASSES) -> Tagger:
    """Train on (text, spans) pairs, by Adam over windows.  Deterministic."""
    xs, ys = [], []
    for text, spans in examples:
        x, y = symbols_of(text), np.zeros(len(text), np.int64)
        for kind, a, b in spans:
            y[a:b] = 1 + KINDS.index(kind)
        for at in range(0, max(1, len(x)), WINDOW):
            own, lab = x[at : at + WINDOW], y[at : at + WINDOW]
            xs.append(np.pad(own, (0, WINDOW - len(own)), constant_values=4))
            ys.append(np.pad(lab, (0, WINDOW - len(lab))))
    x, y = np.array(xs), np.array(ys)
    tagger, r = Tagger.fresh(seed), np.random.default_rng(seed)
    m = {k: np.zeros_like(v) for k, v in tagger.p.items()}
    v = {k: np.zeros_like(w) for k, w in tagger.p.items()}
    step = 0
    for epoch in range(passes):
        rate = 0.02 * (1 - epoch / passes) + 0.001
        order = r.permutation(len(x))
        for k in range(0, len(x), BATCH):
            step += 1
            pick = order[k : k + BATCH]
            _, g = tagger.gradient(x[pick], y[pick])
            norm = np.sqrt(sum((w * w).sum() for w in g.values()))
            for name, w in g.items():
                w = w * min(1, 5 / (norm + 1e-9))
                m[name] = 0.9 * m[name] + 0.1 * w
                v[name] = 0.999 * v[name] + 0.001 * w * w
                tagger.p[name] -= rate * (m[name] / (1 - 0.9**step)) / (np.sqrt(v[name] / (1 - 0.999**step)) + 1e-8)
    return Tagger({k: w.astype(np.float32) for k, w in tagger.p.items()})


def synthetic(n: int = SYNTHETIC, seed: int = 11) -> list[tuple[str, list[tuple[str, int, int]]]]:
    """Labelled sentences: every kind in rule and off-rule forms, and look-alikes that are nothing."""
    r = np.random.default_rng(seed)
    digit = lambda k: "".join(map(str, r.integers(0, 10, k)))
    word = lambda: "".join(r.choice(list("abcdefghilmnoprstuvéüñ"), r.integers(2, 9)))

    def email() -> str:
        host = f"{word()}{digit(int(r.integers(0, 2)))}.{r.choice(['com', 'org', 'net', 'co.uk'])}"
        name = f"{word()}{r.choice(['.', '_', ''])}{digit(int(r.integers(0, 3)))}"
        plain = lambda s: s.translate(str.maketrans("éüñ", "eun"))
        return plain(name) + r.choice(["@", "@", "@", " @ "]) + plain(host)

    def phone() -> str:
        a, b, c = digit(3), digit(3), digit(4)
        return r.choice([f"+1 ({a}) {b}-{c}", f"+{digit(2)} {a} {b} {c}", f"({a}) {b}-{c}"])

    def ip() -> str:
        return ".".join(str(x) for x in r.integers(0, 256, 4))

    def card() -> str:
        body = digit(15)
        whole = next(body + d for d in "0123456789" if _luhn(body + d))
        return r.choice([whole, " ".join(whole[k : k + 4] for k in (0, 4, 8, 12)), "-".join(whole[k : k + 4] for k in (0, 4, 8, 12))])

    def nothing() -> str:
        return r.choice([digit(int(r.integers(1, 9))), f"{digit(1)}.{digit(1)}", f"version {digit(1)}.{digit(1)}.{digit(2)}", f"{word()}@{word()}", f"@{word()}", f"{digit(4)}-{digit(2)}-{digit(2)}", digit(16), digit(20), f"token = \"{word()}{digit(6)}{word()}{digit(9)}\"", f"{digit(2)}:{digit(2)}", f"({digit(2)})", f"{digit(3)} {word()}"])

    make = {"email": email, "ip": ip, "card": card, "phone": phone}
    out = []
    for _ in range(n):
        text, spans = "", []
        while len(text) < WINDOW:
            text += "".join(f"{word().capitalize() if r.random() < 0.1 else word()}{r.choice([' ', ' ', ' ', ', ', '. ', ' | '])}" for _ in range(r.integers(1, 5)))
            if r.random() < 0.5:
                text += nothing()
            else:
                kind = r.choice(KINDS)
                own = make[kind]()
                spans.append((str(kind), len(text), len(text) + len(own)))
                text += own
            text += r.choice([" ", ". ", ", ", "\n"])
        out.append((text[:WINDOW], [(k, a, min(b, WINDOW)) for k, a, b in spans if a < WINDOW]))
    return out


def neighbourhoods(text: str, spans: list[tuple[str, int, int]], most: int = 3) -> list[tuple[str, list[tuple[str, int, int]]]]:
    """Up to ``most`` windows of a rule-labelled text that hold a trigger."""
    out, at = [], 0
    while len(out) < most and (m := _TRIGGER.search(text, at)):
        a = max(0, m.start() - WINDOW // 3)
        b = a + WINDOW
        out.append((text[a:b], [(k, max(x, a) - a, min(y, b) - a) for k, x, y in spans if x < b and y > a]))
        at = b
    return out


def train(docs: DataFrame | None = None, text_col: str = "text", sample_texts: int = SAMPLE_TEXTS) -> Tagger:
    """Fit on synthetic sentences and on rule-labelled windows, three at most of each, of about ``sample_texts`` texts.

    Texts are chosen by a hash of the whole text, so reruns agree and copies count once; windows are
    cut from whole texts where they are read, and only those, of bounded number and length, reach the driver."""
    examples = synthetic()
    if docs is not None:
        share = min(1.0, 8 * sample_texts / max(1, docs.count()))
        t = text_or_empty(text_col)
        some = docs.select(t.alias("t"), F.xxhash64(t).alias("o")).filter(F.pmod(F.xxhash64("o", F.lit("sample")), F.lit(1 << 20)) < int(share * (1 << 20)) + 1).filter(F.col("t").rlike("[0-9@]"))

        def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for b in batches:
                rows = [(o, k, w, joined(spans)) for t, o in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True) for k, (w, spans) in enumerate(neighbourhoods(t, base_spans(t)))]
                o, k, w, spans = zip(*rows) if rows else ((), (), (), ())
                yield pa.record_batch([pa.array(o, pa.int64()), pa.array(k, pa.int32()), pa.array(w, pa.string()), pa.array(spans, pa.string())], names=["o", "k", "w", "spans"])

        windows = some.mapInArrow(cut, "o bigint, k int, w string, spans string").distinct()
        for r in windows.orderBy("o", "k", "w").limit(3 * sample_texts).collect():
            spans = [(kind, int(a), int(b)) for kind, a, b in (x.split(":") for x in r["spans"].split(",") if x)]
            examples.append((r["w"], spans))
    return fit(examples)


def _fits(kind: str, text: str) -> bool:
    """What a network span must hold to be believed."""
    digits = sum("0" <= c <= "9" for c in text)
    if kind == "email":
        return re.fullmatch(r"[A-Za-z0-9._%+-]+ ?@ ?[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", text) is not None
    if kind == "phone":
        return 10 <= digits <= 15 and re.fullmatch(r"\+?[(]?[0-9][0-9 ().-]+[0-9]", text) is not None and ("(" in text or "+" in text)
    if kind == "card":
        return 16 <= digits <= 19 and _luhn("".join(c for c in text if "0" <= c <= "9")) and re.fullmatch(r"[0-9][0-9 .-]+[0-9]", text) is not None
    return re.fullmatch(r"[0-9]+( ?\. ?[0-9]+){3}", text) is not None and all(int(x) <= 255 for x in re.findall(r"[0-9]{1,9}", text))


def stretches(text: str) -> list[tuple[int, int]]:
    """Stretches of the window grid that hold a trigger: [start, end) on the stride."""
    n = len(text)
    need = {w for m in _TRIGGER.finditer(text) for w in ((m.start() // STRIDE) - 1, m.start() // STRIDE) if w >= 0}
    out: list[list[int]] = []
    for w in sorted(need):
        a, b = w * STRIDE, min(n, w * STRIDE + WINDOW)
        if out and a <= out[-1][1]:
            out[-1][1] = max(b, out[-1][1])
        else:
            out.append([a, b])
    return [(a, b) for a, b in out]


def network_spans(texts: list[str], tagger: Tagger, most_windows: int = 2048) -> list[list[tuple[str, int, int]]]:
    """Spans that the network finds in each text, before the rules' own are taken out."""
    out: list[list[tuple[str, int, int]]] = [[] for _ in texts]
    jobs = [(k, a, b) for k, t in enumerate(texts) for a, b in stretches(t)]
    jobs.sort(key=lambda j: j[2] - j[1])
    at = 0
    weight = np.minimum(np.arange(1, WINDOW + 1), np.arange(WINDOW, 0, -1)).astype(np.float32)
    while at < len(jobs):
        now, windows = [], 0
        while at < len(jobs) and (not now or windows < most_windows):
            now.append(jobs[at])
            windows += max(1, -(-(jobs[at][2] - jobs[at][1]) // STRIDE))
            at += 1
        xs, home = [], []
        for j, (k, a, b) in enumerate(now):
            x = symbols_of(texts[k][a:b])
            for s in range(0, max(1, len(x) - STRIDE), STRIDE):
                own = x[s : s + WINDOW]
                xs.append(np.pad(own, (0, WINDOW - len(own)), constant_values=4))
                home.append((j, s, len(own)))
        scores = tagger.emissions(np.array(xs))
        longest = max(b - a for _, a, b in now)
        total = np.zeros((len(now), longest, LABELS), np.float32)
        mass = np.zeros((len(now), longest, 1), np.float32)
        for row, (j, s, n) in zip(scores, home, strict=True):
            total[j, s : s + n] += row[:n] * weight[:n, None]
            mass[j, s : s + n, 0] += weight[:n]
        labels = tagger.viterbi(total / np.maximum(mass, 1e-9))
        for j, (k, a, b) in enumerate(now):
            y = labels[j, : b - a]
            edge = np.flatnonzero(np.diff(y)) + 1
            for lo, hi in zip(np.concatenate([[0], edge]), np.concatenate([edge, [len(y)]]), strict=True):
                if y[lo]:
                    kind = KINDS[y[lo] - 1]
                    lo, hi = int(lo) + a, int(hi) + a
                    while lo < hi and texts[k][lo].isspace():
                        lo += 1
                    while hi > lo and (texts[k][hi - 1].isspace() or texts[k][hi - 1] in ".,"):
                        hi -= 1
                    if _fits(kind, texts[k][lo:hi]):
                        out[k].append((kind, lo, hi))
    return out


def merged(base: list[tuple[str, int, int]], more: list[tuple[str, int, int]]) -> list[tuple[str, int, int]]:
    """Base spans, and those of ``more`` that overlap none; in kind order, then by start."""
    import bisect

    taken = sorted((a, b) for _, a, b in base)
    starts, reach, top = [a for a, _ in taken], [], 0
    for _, b in taken:
        top = max(top, b)
        reach.append(top)
    free = [s for s in more if not ((k := bisect.bisect_left(starts, s[2])) and reach[k - 1] > s[1])]
    return sorted(base + free, key=lambda s: (KINDS.index(s[0]), s[1], s[2]))


def joined(spans: list[tuple[str, int, int]]) -> str:
    return ",".join(f"{k}:{a}:{b}" for k, a, b in spans)


def find(docs: DataFrame, tagger: Tagger | None = None, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, base ARRAY, spans ARRAY of (kind, start, end)) of every row, whole texts.

    Null text counts as empty; rows that repeat are each a row; an empty table gives an
    empty result.  Without a ``tagger`` one is trained on ``docs`` first."""
    tagger = tagger or train(docs, text_col)
    span = pa.struct([("kind", pa.string()), ("start", pa.int64()), ("end", pa.int64())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            texts = b.column(1).to_pylist()
            base = [base_spans(t) for t in texts]
            both = [merged(x, y) for x, y in zip(base, network_spans(texts, tagger), strict=True)]
            shaped = [pa.array([[dict(zip(("kind", "start", "end"), s, strict=True)) for s in row] for row in rows], pa.list_(span)) for rows in (base, both)]
            yield pa.record_batch([b.column(0), *shaped], names=["doc_id", "base", "spans"])

    kinds = "array<struct<kind:string,start:bigint,end:bigint>>"
    src = docs.select(F.col(id_col).cast("bigint").alias("doc_id"), text_or_empty(text_col).alias("t"))
    return src.mapInArrow(run, f"doc_id bigint, base {kinds}, spans {kinds}")


def redact(docs: DataFrame, spans: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Documents with every span replaced by its kind in square brackets; other columns as they were.

    ``spans`` is the result of ``find``; its rows are matched by id, so ids must be unique."""
    names = docs.columns
    own = spans.select(F.col("doc_id").alias("_span_id"), F.array_sort(F.transform("spans", lambda s: F.struct(s["start"], s["end"], s["kind"]))).alias("_spans"))
    t = F.col(text_col)
    start = F.struct(F.lit("").alias("done"), F.lit(0).cast("bigint").alias("at"))
    step = lambda acc, s: F.struct(F.concat(acc["done"], F.substring(t, acc["at"].cast("int") + 1, F.greatest(F.lit(0), (s["start"] - acc["at"]).cast("int"))), F.concat(F.lit("["), s["kind"], F.lit("]"))).alias("done"), F.greatest(acc["at"], s["end"]).alias("at"))
    end = lambda acc: F.concat(acc["done"], F.substring(t, acc["at"].cast("int") + 1, F.length(t)))
    joined_rows = docs.join(own, F.col(id_col) == F.col("_span_id"), "left")
    new = F.when(F.size("_spans") > 0, F.aggregate("_spans", start, step, end)).otherwise(t)
    return joined_rows.select(*[new.alias(text_col) if c == text_col else F.col(c) for c in names])


def sha256(text: str) -> str:
    return hashlib.sha256(text.encode()).hexdigest()
