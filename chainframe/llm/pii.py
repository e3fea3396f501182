"""Personal data: patterns, and a character-level bidirectional LSTM with CRF transitions that adds what they miss.

The patterns give the base spans.  The network is trained in numpy on labelled spans made from a counter (``N_EXAMPLES`` texts, written
forms and broken-up ones: "name (at) host.example", "ann at host dot org", "10 . 0 . 0 . 1", "(555) 010-0199").  At work a text is
covered by overlapping windows; the tag scores of the windows are merged with weights that fall towards a window's ends, and one Viterbi
pass over each covered stretch decodes it globally.  A decoded span is added if it overlaps no base span and passes the check of its kind
(``passes``): octets of an address, Luhn digits of a card, number of digits of a phone, an at sign (written or spelled out) in an email.

So an added span must hold a digit, ``@``, a bracketed ``at``, or the word ``at`` before a ``dot`` (``TRIGGER``).  A window without one can add
no span and is not run; the whole text is searched for triggers, and each has 32 characters of context at least on both sides.

Defined results: a null text is empty; texts of any length are searched whole; of equal starts the kinds stand in the order below;
repeated rows are searched one by one; an empty table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

import functools
import random
import re
import unicodedata
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

KINDS = ("email", "ip", "card", "phone")
TAGS = ("O", *(f"{p}-{k}" for k in KINDS for p in ("B", "I")))
WINDOW, STRIDE = 64, 32
#: Training: texts and their length, sizes of the network, passes over the texts (the last one with the transitions), texts at a time, seed.
N_EXAMPLES, TRAINED_LENGTH, EMBED, HIDDEN, EPOCHS, BATCH, SEED = 8000, 56, 12, 20, 5, 32, 3

# --- base spans ------------------------------------------------------------------------------------------------------

_LOCAL = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")
_DOMAIN = re.compile(r"[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+")
#: A match of digits and dots can only start where a run of digits starts, so runs are not tried again from inside.
_IP = re.compile(r"(?<![0-9])[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++")
_CARD = re.compile(r"[0-9](?:[\x20-]?[0-9])+")
_PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")


def luhn(digits: str) -> bool:
    total = sum(map(int, digits[-1::-2])) + sum(sum(divmod(2 * int(d), 10)) for d in digits[-2::-2])
    return total % 10 == 0


def octets(parts: list[str]) -> bool:
    return len(parts) == 4 and all(len(p.lstrip("0")) <= 3 and int(p.lstrip("0") or 0) <= 255 for p in parts)


def base_spans(text: str) -> list[tuple[int, int, str]]:
    """(start, end, kind) of the patterns' matches that pass their check, by start, then kind."""
    found, last = [], 0
    at = text.find("@")
    while at >= 0:
        start = at
        while start > last and text[start - 1] in _LOCAL:
            start -= 1
        if start < at and (m := _DOMAIN.match(text, at + 1)):
            last = m.end()
            found.append((start, last, "email"))
        at = text.find("@", max(at + 1, last))
    found += [(m.start(), m.end(), "ip") for m in _IP.finditer(text) if octets(m.group().split("."))]
    for m in _CARD.finditer(text):
        digits = m.group().replace(" ", "").replace("-", "")
        if 12 <= len(digits) <= 19 and luhn(digits):
            found.append((m.start(), m.end(), "card"))
    if "+" in text:
        found += [(m.start(), m.end(), "phone") for m in _PHONE.finditer(text) if 9 <= sum(c.isdigit() for c in m.group()) <= 15]
    return sorted(found, key=lambda s: (s[0], KINDS.index(s[2])))


# --- labelled spans --------------------------------------------------------------------------------------------------


#: Common words (English, French, German, Spanish) and word endings, for the prose between the spans.
PROSE = "the and of to in is was at on that it for with as his he be by had not are but from or have an they which one you were all her she there would their we him been has when who will no more if out so up said what its about than into them can only other time new some could these two may first then do any like my now over such our man me even most made after also did many before must years back through where much your way well down should because each just people how too little state good very make world still see own work men day get here old both between life being under three never know same last another while us off might great go come since against right came take used himself few house use during without again place around however home small found thought went say part once general high upon school every don does got united left number course war until always away something fact though water less public put thing almost hand enough far took head yet better dot le la les de des et un une est que qui dans pour pas sur plus avec il elle ce se son sa ses der die das und ist von zu den mit sich auf ein eine dem nicht als auch es an werden aus er hat dass sie nach wird bei einer um am sind noch wie einem el los las del en por con para una su lo como pero sus ya este si entre cuando muy sin sobre ser tiene todo desde mas".split()


def labelled_texts(n: int = N_EXAMPLES, seed: int = SEED) -> list[tuple[str, list[tuple[int, int, str]]]]:
    """``n`` texts of up to TRAINED_LENGTH characters with their spans: all kinds in plain and broken-up forms, prose, and numbers that are none of them."""
    r = random.Random(seed)
    pick = lambda *x: r.choice(x)
    num = lambda k: "".join(r.choices("0123456789", k=k))
    made = lambda lo, hi: "".join(r.choices("etaoinshrdlucmfwygpbvkjxqz", k=r.randrange(lo, hi)))

    def word() -> str:
        w = r.choice(PROSE) if r.random() < 0.75 else made(2, 11)
        return w.capitalize() if r.random() < 0.08 else w.upper() if r.random() < 0.02 else w

    def name() -> str:
        return pick(made(1, 9), made(3, 8), r.choice(PROSE))

    def card() -> str:
        d = num(pick(15, 15, 15, 14, 13))
        d += next(str(k) for k in range(10) if luhn(d + str(k)))
        sep = pick("", " ", "-", ".", " - ", "/", " . ")
        return sep.join(d[k : k + 4] for k in range(0, len(d), 4))

    def email() -> str:
        left, right = pick(("(", ")"), ("[", "]"), ("{", "}"))
        gap = pick(" ", "")
        at, dot = pick(("@", "."), ("@", " . "), (" @ ", "."), (gap + left + pick("at", "AT") + right + gap, pick(".", gap + left + pick("dot", "DOT") + right + gap)), (" at ", " dot "), (f" {left}at{right} ", " dot "))
        inner = " dot " if dot == " dot " and r.random() < 0.4 else pick("", "", ".", "_", "-")
        return name() + (inner + made(2, 8) if inner else "") + pick("", "", num(r.randrange(1, 4))) + at + made(2, 10) + pick("", "", "-" + made(2, 6)) + dot + pick("com", "org", "net", "example", "de", "fr", "es", "edu", "io", "info", made(2, 4))

    def ip() -> str:
        return pick(".", ".", " . ", "[.]", "(.)", ". ", "[dot]", " dot ").join(str(x) for x in (r.randrange(256) for _ in range(4)))

    def phone() -> str:
        a, b, c, country = num(3), num(3), num(4), num(r.randrange(1, 4))
        s = pick(" ", "-", ".", " ")
        return pick(f"+1 ({a}) {b}-{c}", f"({a}) {b}{s}{c}", f"({a}){s}{b}{s}{c}", f"{a}{s}{b}{s}{c}", f"+{country}{s}{a}{s}{b}{s}{c}", f"00{num(2)}{s}{a}{s}{b}{c}", f"0{num(2)}{s}{num(4)}{s}{num(4)}", f"0{num(1)}{s}{num(2)}{s}{num(2)}{s}{num(2)}{s}{num(2)}")

    def none() -> str:
        forms = (
            lambda: num(r.randrange(1, 9)), lambda: f"20{num(2)}-0{num(1)}-1{num(1)}", lambda: f"1{num(1)}/0{num(1)}/20{num(2)}", lambda: f"{num(1)}.{num(2)}", lambda: f"{num(1)}.{num(1)}.{num(1)}", lambda: f"{num(2)}:{num(2)}",
            lambda: f"{num(2)}:{num(2)}:{num(2)}", lambda: f"${num(3)}", lambda: f"({num(4)})", lambda: f"v{num(1)}.{num(2)}", lambda: f"{num(2)}%", lambda: "".join(r.choices("0123456789abcdef", k=pick(8, 32, 40))),
            lambda: num(16), lambda: f"{num(1)} @ {num(2)}", lambda: f"{num(3)},{num(3)}", lambda: "@" + made(3, 9), lambda: f"{num(3)}-{num(3)}", lambda: f"{num(2)} {pick('jan', 'mai', 'juli', 'octubre')} {num(4)}",
            lambda: f"19{num(2)}-20{num(2)}", lambda: f"{num(4)} {num(4)}", lambda: f"{num(1)}, {num(1)}, {num(2)}", lambda: f"at {num(2)} {r.choice(PROSE)}", lambda: f"{made(3, 8)}.{pick('html', 'txt', 'py')}", lambda: f"https://{made(3, 9)}.com/{made(2, 8)}",
            lambda: f"<{made(1, 6)}>", lambda: f"[{num(2)}]", lambda: f"({r.choice(PROSE)})", lambda: f"{r.choice(PROSE)} at {r.choice(PROSE)} {r.choice(PROSE)}.", lambda: f"{r.choice(PROSE)}. {r.choice(PROSE)}", lambda: "a dot in the",
            lambda: "dot com", lambda: "at the", lambda: f"{num(2)} + {num(2)} = {num(2)}", lambda: f"#{num(4)}", lambda: f"{num(3)} {r.choice(PROSE)} {num(3)}", lambda: f"x{num(2)}y{num(2)}",
            lambda: "|---|---|", lambda: "***", lambda: "####", lambda: f"{num(1)}) {r.choice(PROSE)}",
        )
        return r.choice(forms)()

    make = {"email": email, "ip": ip, "card": card, "phone": phone}
    out = []
    for _ in range(n):
        text, spans, prose = "", [], r.random() < 0.35
        while len(text) < TRAINED_LENGTH + 40:
            kind = "word" if prose and r.random() < 0.93 else pick("word", "word", "word", "word", "word", "none", "none", "email", *KINDS)
            if kind in make:
                s = make[kind]()
                spans.append((len(text), len(text) + len(s), kind))
            else:
                s = none() if kind == "none" else word()
            text += s + pick(" ", " ", " ", " ", ", ", ". ", "\n", " | ", '" ', ": ", "; ")
        size = r.randrange(8, TRAINED_LENGTH + 1) if r.random() < 0.1 else TRAINED_LENGTH
        cut = r.randrange(max(1, len(text) - size + 1))
        out.append((text[cut : cut + size], [(max(0, a - cut), min(size, b - cut), k) for a, b, k in spans if a >= cut - 6 and b <= cut + size]))
    return out


# --- network ---------------------------------------------------------------------------------------------------------


def _class_table() -> np.ndarray:
    """Classes of characters: digits are one, letters are themselves in lower case without accents, other ASCII signs are themselves."""
    table, named = np.zeros(0x251, np.int64), {}
    for c in range(0x250):
        ch = chr(c)
        plain = unicodedata.normalize("NFKD", ch)[0].lower() if ch.isalpha() else ch
        ch = "0" if ch.isdigit() else " " if ch.isspace() else plain if ord(plain) < 128 else "a" if ch.isalpha() else "other"
        table[c] = named.setdefault(ch, len(named) + 1)
    table[0x250] = named.setdefault("other", len(named) + 1)
    return table


_CLASSES = _class_table()
N_CLASSES = int(_CLASSES.max()) + 1


def classes(text: str) -> np.ndarray:
    codes = np.frombuffer(text.encode("utf-32-le", "replace"), np.uint32)
    return _CLASSES[np.minimum(codes, 0x250)]


def _gates(z: np.ndarray, k: int) -> np.ndarray:
    """Input, forget and output gates (logistic, half a tangent) and new content (tangent), in place."""
    z[..., : 3 * k] *= 0.5
    np.tanh(z, out=z)
    z[..., : 3 * k] *= 0.5
    z[..., : 3 * k] += 0.5
    return z


def lstm(pre: np.ndarray, u: np.ndarray, keep: bool = False):
    """Hidden states (time, direction, batch, hidden) from the inputs' part of the gates; with ``keep`` also what the gradient needs."""
    t, two, n, _ = pre.shape
    k = u.shape[1]
    h, c = np.zeros((two, n, k), pre.dtype), np.zeros((two, n, k), pre.dtype)
    out, held = np.empty((t, two, n, k), pre.dtype), []
    for s in range(t):
        z = _gates(pre[s] + h @ u, k)
        before, h_before = c, h
        c = z[..., k : 2 * k] * c + z[..., :k] * z[..., 3 * k :]
        tc = np.tanh(c)
        h = z[..., 2 * k : 3 * k] * tc
        out[s] = h
        if keep:
            held.append((z, before, tc, h_before))
    return (out, held) if keep else out


def lstm_gradient(dout: np.ndarray, u: np.ndarray, held: list) -> tuple[np.ndarray, np.ndarray]:
    """Gradients by the inputs' part of the gates and by the recurrent weights."""
    t, two, n, k = dout.shape
    dpre, du = np.empty((t, two, n, 4 * k), dout.dtype), np.zeros_like(u)
    dh, dc = np.zeros((two, n, k), dout.dtype), np.zeros((two, n, k), dout.dtype)
    ut = u.transpose(0, 2, 1)
    for s in range(t - 1, -1, -1):
        z, before, tc, h_before = held[s]
        i, f, o, g = (z[..., q * k : (q + 1) * k] for q in range(4))
        dh = dh + dout[s]
        dc = dc + dh * o * (1.0 - tc * tc)
        d = dpre[s]
        d[..., :k] = dc * g
        d[..., k : 2 * k] = dc * before
        d[..., 2 * k : 3 * k] = dh * tc
        d[..., : 3 * k] *= z[..., : 3 * k] * (1.0 - z[..., : 3 * k])
        d[..., 3 * k :] = dc * i * (1.0 - g * g)
        du += h_before.transpose(0, 2, 1) @ d
        dh, dc = d @ ut, dc * f
    return dpre, du


def _lse(x: np.ndarray, axis: int) -> np.ndarray:
    m = x.max(axis, keepdims=True)
    return (m + np.log(np.exp(x - m).sum(axis, keepdims=True))).squeeze(axis)


def crf_gradient(e: np.ndarray, trans: np.ndarray, y: np.ndarray):
    """Mean negative log likelihood of tags ``y`` (time, batch) and its gradients by scores and transitions."""
    t, n, k = e.shape
    a, b = np.empty_like(e), np.zeros_like(e)
    a[0] = e[0]
    for s in range(1, t):
        a[s] = e[s] + _lse(a[s - 1][:, :, None] + trans, 1)
    for s in range(t - 2, -1, -1):
        b[s] = _lse(trans + (e[s + 1] + b[s + 1])[:, None, :], 2)
    z = _lse(a[-1], 1)
    p = np.exp(a + b - z[:, None])
    rows = np.arange(n)
    gold = sum(e[s, rows, y[s]].sum() for s in range(t)) + sum(trans[y[s - 1], y[s]].sum() for s in range(1, t))
    de = p.copy()
    dt = np.zeros_like(trans)
    for s in range(t):
        de[s, rows, y[s]] -= 1
        if s:
            dt += np.exp(a[s - 1][:, :, None] + trans + (e[s] + b[s])[:, None, :] - z[:, None, None]).sum(0)
            np.add.at(dt, (y[s - 1], y[s]), -1)
    return (z.sum() - gold) / n, de / n, dt / n


def trained(n_examples: int = N_EXAMPLES, epochs: int = EPOCHS, seed: int = SEED) -> dict[str, np.ndarray]:
    """Weights fitted to ``n_examples`` labelled texts (Adam); once per process."""
    return _trained(n_examples, epochs, seed)


@functools.cache
def _trained(n_examples: int, epochs: int, seed: int) -> dict[str, np.ndarray]:
    r = np.random.default_rng(seed)
    data = labelled_texts(n_examples, seed)
    x = np.zeros((len(data), TRAINED_LENGTH), np.int64)  # beyond a text's end: class 0
    for row, (t, _) in enumerate(data):
        x[row, : len(t)] = classes(t)
    y = np.zeros(x.shape, np.int64)
    for row, (_, spans) in enumerate(data):
        for a, b, kind in spans:
            y[row, a:b] = TAGS.index(f"I-{kind}")
            y[row, a] = TAGS.index(f"B-{kind}")
    k, h, t = len(TAGS), HIDDEN, TRAINED_LENGTH
    init = lambda *shape: r.normal(0, 1 / np.sqrt(shape[-2]), shape)
    p = {"embed": r.normal(0, 0.5, (N_CLASSES, EMBED)), "out": init(2 * h, k), "bias": np.zeros(k), "trans": np.zeros((k, k))}
    p |= {"w": init(2, EMBED, 4 * h), "u": init(2, h, 4 * h), "c": np.tile(np.r_[np.zeros(h), np.full(h, 2.0), np.zeros(2 * h)], (2, 1))}
    p = {q: z.astype(np.float32) for q, z in p.items()}
    m, v, step = {q: np.zeros_like(z) for q, z in p.items()}, {q: np.zeros_like(z) for q, z in p.items()}, 0
    total = epochs * (len(x) // BATCH)
    for epoch in range(epochs):
        order = r.permutation(len(x))
        for at in range(0, len(x) - BATCH + 1, BATCH):
            some = order[at : at + BATCH]
            xi, yi = x[some].T, y[some].T
            ways = np.stack([xi, xi[::-1]], axis=1)  # time, direction, batch
            emb = p["embed"][ways]
            pre = emb @ p["w"] + p["c"][:, None, :]
            hs, kept = lstm(pre, p["u"], True)
            both = np.concatenate([hs[:, 0], hs[::-1, 1]], axis=2)
            e = both @ p["out"] + p["bias"]
            if epoch == epochs - 1:
                _, de, dt = crf_gradient(e.astype(np.float64), p["trans"].astype(np.float64), yi)
            else:  # place by place at first, which is cheaper
                q = np.exp(e - e.max(2, keepdims=True))
                de = q / q.sum(2, keepdims=True)
                np.put_along_axis(de, yi[..., None], np.take_along_axis(de, yi[..., None], 2) - 1.0, 2)
                de, dt = de / BATCH, np.zeros((k, k))
            de = de.astype(np.float32)
            g = {"trans": dt.astype(np.float32), "bias": de.sum((0, 1)), "out": both.reshape(-1, 2 * h).T @ de.reshape(-1, k)}
            dboth = de @ p["out"].T
            dpre, g["u"] = lstm_gradient(np.stack([dboth[:, :, :h], dboth[::-1, :, h:]], axis=1), p["u"], kept)
            g["c"] = dpre.sum((0, 2))
            flat = lambda z: z.transpose(1, 0, 2, 3).reshape(2, t * BATCH, -1)
            g["w"] = flat(emb).transpose(0, 2, 1) @ flat(dpre)
            hot = np.zeros((N_CLASSES, 2 * t * BATCH), np.float32)
            hot[ways.ravel(), np.arange(hot.shape[1])] = 1.0
            g["embed"] = hot @ (dpre @ p["w"].transpose(0, 2, 1)).reshape(-1, EMBED)
            step += 1
            rate = 0.02 * min(1.0, step / 40) * (1 - step / (total + 1))
            size = np.sqrt(sum(float((z * z).sum()) for z in g.values()))
            for q, z in g.items():
                z = z * min(1.0, 8.0 / size)
                m[q] = 0.9 * m[q] + 0.1 * z
                v[q] = 0.99 * v[q] + 0.01 * z * z
                p[q] = p[q] - np.float32(rate) * (m[q] / (1 - 0.9**step)) / (np.sqrt(v[q] / (1 - 0.99**step)) + 1e-8)
    return {q: z.astype(np.float32) for q, z in p.items()}


def window_scores(x: np.ndarray, p: dict[str, np.ndarray]) -> np.ndarray:
    """Tag scores (window, time, tag) of windows of character classes."""
    table = p["embed"] @ p["w"] + p["c"][:, None, :]  # direction, class: the inputs' part of the gates
    pre = np.stack([table[0][x.T], table[1][x.T[::-1]]], axis=1)
    h = lstm(pre, p["u"])
    return (np.concatenate([h[:, 0], h[::-1, 1]], axis=2) @ p["out"] + p["bias"]).transpose(1, 0, 2)


def _structure() -> np.ndarray:
    """Zero where a tag may follow another, a large penalty elsewhere: I follows B or I of its kind only."""
    k = len(TAGS)
    out = np.zeros((k, k), np.float32)
    for b, tag in enumerate(TAGS):
        if tag[0] == "I":
            out[:, b] = -1e4
            out[b, b] = out[TAGS.index("B" + tag[1:]), b] = 0
    return out


def viterbi(e: np.ndarray, trans: np.ndarray) -> np.ndarray:
    """Best tag sequence of a stretch (time, tag)."""
    trans = trans + _structure()
    best, back = e[0] + np.array([-1e4 if t[0] == "I" else 0 for t in TAGS], e.dtype), np.zeros(e.shape, np.int64)
    for s in range(1, len(e)):
        step = best[:, None] + trans
        back[s] = step.argmax(0)
        best = step.max(0) + e[s]
    path = [int(best.argmax())]
    for s in range(len(e) - 1, 0, -1):
        path.append(int(back[s][path[-1]]))
    return np.array(path[::-1])


def tag_spans(tags: np.ndarray, offset: int) -> list[tuple[int, int, str]]:
    out, start, kind = [], None, ""
    for k, t in enumerate([*tags.tolist(), 0]):
        name = TAGS[t]
        if start is not None and name[0] != "I":
            out.append((offset + start, offset + k, kind))
            start = None
        if name[0] == "B":
            start, kind = k, name[2:]
    return out


# --- search ----------------------------------------------------------------------------------------------------------

#: Without one of these no span passes its check.
_AT_SIGN = re.compile(r"@|[(\[{<]\s?at\s?[)\]}>]|(?<![a-z])at(?![a-z])(?=[^\n]{1,40}?(?<![a-z])dot(?![a-z]))", re.IGNORECASE)
TRIGGER = re.compile(f"[0-9]|{_AT_SIGN.pattern}", re.IGNORECASE)
#: Signs that a span does not end with.
_TAIL = " ,.;:|\"'\n\t"
_WEIGHT = np.minimum(np.arange(1, WINDOW + 1), np.arange(WINDOW, 0, -1)).astype(np.float32)


def passes(kind: str, s: str) -> bool:
    """The check of an added span."""
    digits = re.sub(r"[^0-9]", "", s)
    if kind == "ip":
        return octets(re.findall("[0-9]+", s))
    if kind == "card":
        return 12 <= len(digits) <= 19 and luhn(digits)
    return bool(_AT_SIGN.search(s)) if kind == "email" else 9 <= len(digits) <= 15


class Finder:
    """Finds spans in many texts; windows of all texts of a batch go through the network together."""

    def __init__(self, weights: dict[str, np.ndarray], rows_at_once: int = 1024):
        self.p, self.rows = weights, rows_at_once

    def stretches(self, text: str) -> list[int]:
        """Numbers of the windows to run: those that hold a trigger."""
        marks = {m.start() // STRIDE for m in TRIGGER.finditer(text)}
        return sorted({w for k in marks for w in (k - 1, k) if w >= 0})

    def added(self, texts: list[str]) -> list[list[tuple[int, int, str]]]:
        """Spans that the network finds in each text, before they are checked against base spans."""
        jobs = [(k, w) for k, t in enumerate(texts) for w in self.stretches(t)]
        held = {k: classes(texts[k]) for k in {k for k, _ in jobs}}
        out: list[list[tuple[int, int, str]]] = [[] for _ in texts]
        run: dict | None = None

        def close() -> None:
            if run:
                e = run["sum"][: run["end"]] / run["weight"][: run["end"], None]
                for a, b, kind in tag_spans(viterbi(e, self.p["trans"]), run["from"]):
                    trimmed = texts[run["text"]][a:b].rstrip(_TAIL)
                    if passes(kind, trimmed):
                        out[run["text"]].append((a, a + len(trimmed), kind))

        for at in range(0, len(jobs), self.rows):
            part = jobs[at : at + self.rows]
            x = np.zeros((len(part), WINDOW), np.int64)
            for row, (k, w) in enumerate(part):
                piece = held[k][w * STRIDE : w * STRIDE + WINDOW]
                x[row, : len(piece)] = piece
            for (k, w), scores in zip(part, window_scores(x, self.p), strict=True):
                begin, n = w * STRIDE, min(WINDOW, len(held[k]) - w * STRIDE)
                if run is None or run["text"] != k or begin > run["from"] + run["end"]:
                    close()
                    run = {"text": k, "from": begin, "end": 0, "sum": np.zeros((4 * WINDOW, len(TAGS)), np.float32), "weight": np.zeros(4 * WINDOW, np.float32)}
                o = begin - run["from"]
                if o + WINDOW > len(run["sum"]):
                    run["sum"], run["weight"] = np.concatenate([run["sum"], np.zeros_like(run["sum"])]), np.concatenate([run["weight"], np.zeros_like(run["weight"])])
                run["sum"][o : o + n] += scores[:n] * _WEIGHT[:n, None]
                run["weight"][o : o + n] += _WEIGHT[:n]
                run["end"] = max(run["end"], o + n)
        close()
        return out

    def find(self, texts: list[str]) -> list[tuple[list, list]]:
        """For each text its base spans and the added ones that overlap none of them."""
        base = [base_spans(t) if TRIGGER.search(t) else [] for t in texts]
        out = []
        for b, extra in zip(base, self.added(texts), strict=True):
            kept: list[tuple[int, int, str]] = []
            for a, e, kind in sorted(extra):
                if all(e <= x or a >= y for x, y, _ in b) and all(e <= x or a >= y for x, y, _ in kept):
                    kept.append((a, e, kind))
            out.append((b, kept))
        return out


SPANS = "array<struct<start:long,end:long,kind:string>>"
_SPAN = pa.list_(pa.struct([("start", pa.int64()), ("end", pa.int64()), ("kind", pa.string())]))


def _rows(weights: dict[str, np.ndarray]):
    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        finder = Finder(weights)
        for b in batches:
            texts = [t or "" for t in b.column("text").to_pylist()]
            found = finder.find(texts)
            pack = lambda spans: [{"start": a, "end": e, "kind": k} for a, e, k in spans]
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), pa.array([pack(x) for x, _ in found], _SPAN), pa.array([pack(x) for _, x in found], _SPAN)], names=["doc_id", "base", "added"])

    return rows


def find_spans(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", n_examples: int = N_EXAMPLES) -> DataFrame:
    """doc_id, base and added (arrays of start, end, kind) of every document."""
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text"))
    return rows.mapInArrow(_rows(trained(n_examples)), f"doc_id long, base {SPANS}, added {SPANS}")


def span_line(spans: list[tuple[int, int, str]]) -> str:
    return ",".join(f"{k}:{a}:{b}" for a, b, k in sorted(spans, key=lambda s: (s[0], KINDS.index(s[2]), s[1])))


def digests(found: DataFrame) -> DataFrame:
    """Counts of the base spans, their digest, and all spans in one line."""
    line = lambda c: F.array_join(F.transform(F.sort_array(F.transform(c, lambda s: F.struct(s["start"], F.array_position(F.array(*[F.lit(k) for k in KINDS]), s["kind"]).alias("place"), s["end"], s["kind"]))), lambda s: F.concat_ws(":", s["kind"], s["start"].cast("string"), s["end"].cast("string"))), ",")
    count = lambda k: F.size(F.filter("base", lambda s: s["kind"] == k)).cast("long").alias(f"n_{k}")
    return found.select("doc_id", *[count(k) for k in KINDS], F.sha2(line(F.col("base")), 256).alias("base_sha256"), line(F.concat("base", "added")).alias("spans"), F.size("added").cast("long").alias("n_added"))
