"""Personal data by a skip-chain conditional random field over pattern matches.

Base spans are the fixed patterns (email, ip, card, phone), found in linear time in each whole text.
The field labels the white-space tokens O, email, ip, card, phone or secret (passwords, keys, tokens). All
tokens are nodes of the chain; those without a digit or ``@`` are observed as O (the label set says so), so
what they send a neighbour is one row of the chain's table and needs no message. Tokens of base spans are
clamped to their kind. Factors: shape of the token, cue words before it on its line (its own part before
``=`` or ``:`` included), chain neighbours, and distant tokens with the same digits, the same last seven
digits, the same address or the same key (skip edges from one of them, in a base span if one is, to all
others). Marginals come from loopy belief propagation with a fixed number of damped rounds, all edges of a
chunk at once, so a document's result doesn't depend on its neighbours. Tokens whose best kind reaches
``threshold`` become added spans; base spans always stay. Of an assignment (``password=...``) only the
value is a span.

Weights are learnt at start by gradient steps on the same field (beliefs against labels) over
documents generated from a seed: full mentions, later short mentions, assignments, and look-alikes
(numbers, dates, versions, hashes and quoted words without a cue).

Defined results: null and empty texts have no spans; texts of any length are read whole; repeated rows
are answered one by one; ``keep`` columns are passed through untouched, and a column of the input named as
an added one raises ``ValueError`` (name the added one with ``out``); an empty table gives an empty result.
"""

from __future__ import annotations

import random
import re
from bisect import bisect_left
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import text_chunks

KINDS = ("email", "ip", "card", "phone")
_SPACE = " \t\n\v\f\r"
_LOCAL = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")
_DOMAIN = re.compile(r"[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+")
_DOTTED = re.compile(r"[0-9]++(?:\.[0-9]++)*+")
_LABEL = re.compile(r"\A[A-Za-z]+[:.](?=[+(0-9])")  # tel:555-6532 looks like 555-6532
_CARD = re.compile(r"[0-9](?:[\x20-]?[0-9])+")
_PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")
_CANDIDATE = re.compile(r"[0-9@][^\x20\x09-\x0D]*+")
_NOT_DIGIT = re.compile(r"[^0-9]+")


def luhn(digits: str) -> bool:
    total = 0
    for i, c in enumerate(reversed(digits)):
        d = ord(c) - 48
        if i % 2:
            d = d * 2 - 9 * (d > 4)
        total += d
    return total % 10 == 0


def _emails(text: str):
    end, at = 0, text.find("@")
    while at >= 0:
        start = at
        while start > end and text[start - 1] in _LOCAL:
            start -= 1
        found = _DOMAIN.match(text, at + 1) if start < at else None
        if found:
            end = found.end()
            yield start, end
        at = text.find("@", max(at + 1, end))


def _quads(text: str):
    """Runs of dotted numbers, four at a time."""
    for m in _DOTTED.finditer(text):
        if m.group().count(".") < 3:
            continue
        parts, at = m.group().split("."), m.start()
        for i in range(0, len(parts) - 3, 4):
            own = parts[i : i + 4]
            length = sum(map(len, own)) + 3
            if all(len(p := x.lstrip("0")) < 3 or len(p) == 3 and p <= "255" for x in own):
                yield at, at + length
            at += length + 1


def base_spans(text: str) -> list[tuple[str, int, int]]:
    """(kind, start, end) of the fixed patterns, by kind as listed, then start."""
    out = [("email", a, b) for a, b in _emails(text)]
    out += [("ip", a, b) for a, b in _quads(text)]
    for m in _CARD.finditer(text):
        if m.end() - m.start() >= 16 and 16 <= len(d := _NOT_DIGIT.sub("", m.group())) <= 19 and luhn(d):
            out.append(("card", m.start(), m.end()))
    if "+" in text:
        for m in _PHONE.finditer(text):
            if 8 <= sum(c.isdigit() for c in m.group()) <= 15:
                out.append(("phone", m.start(), m.end()))
    return out


# ---------------------------------------------------------------- the field

LABELS = ("", *KINDS, "secret")
L = len(LABELS)
#: Words that announce a kind, by kind (other languages' words can be added).
CUES = {
    "email": ("email", "mail", "contact", "cc", "sender", "recipient", "reply"),
    "ip": ("ip", "host", "address", "addr", "server", "client", "gateway", "peer"),
    "card": ("card", "visa", "mastercard", "credit", "debit", "pan", "payment"),
    "phone": ("phone", "tel", "telephone", "call", "mobile", "cell", "fax", "whatsapp", "dial"),
    "secret": ("token", "secret", "password", "passwd", "pwd", "key", "apikey", "api", "auth", "bearer", "credential", "credentials", "access", "private", "passphrase", "pin"),
    "": ("version", "order", "invoice", "page", "year", "commit", "sha", "checksum", "revision", "build", "isbn", "serial", "id", "hash", "digest", "md5", "row", "chapter"),
}
_CUE_KIND = {w: list(CUES).index(k) for k, ws in CUES.items() for w in ws}
_WORD = re.compile(r"[A-Za-z]+")
_QUOTES = ".,;:!?\"'`()<>[]{}"
_ASSIGNED = re.compile(r"\A[\"'`]?[A-Za-z][A-Za-z0-9_.-]*[\"'`]?(?:=|:(?!//))(?=.)")
SHAPES = 36
N_FEATURES = SHAPES + 2 * len(CUES) + 1
#: Characters before a token that are searched for cue words (its line only).
LOOK_BACK = 40


def _nodes(text: str) -> list[tuple[int, int]]:
    """Tokens with a digit or @, as (start, end)."""
    out, last = [], 0
    for m in _CANDIDATE.finditer(text):
        at = m.start()
        start = max(max(text.rfind(c, last, at) for c in _SPACE) + 1, last)
        out.append((start, m.end()))
        last = m.end()
    return out


def value_of(token: str) -> tuple[int, int]:
    """(begin, end) of a token's value: what stands after an assignment, without quotes and brackets."""
    begin, end = 0, len(token)
    if "@" not in token and (m := _ASSIGNED.match(token)):
        begin = m.end()
    while begin < end and token[begin] in ".,;:!?\"'`<>[]{}":
        begin += 1
    if begin and token[begin - 1] in "\"'`" and (close := token.find(token[begin - 1], begin)) > begin:
        end = close  # a quoted value ends at its closing quote
    while end > begin and token[end - 1] in ".,;:!?\"'`<>[]{}":
        end -= 1
    return begin, end


def _features(token: str, before: str = "") -> list[int]:
    a, b = value_of(token)
    head, token = token[:a], _LABEL.sub("", token[a:b], count=1)
    core = token.strip(_QUOTES)
    digits = _NOT_DIGIT.sub("", core)
    n = len(digits)
    size = len(core)
    upper, lower = any("A" <= c <= "Z" for c in core), any("a" <= c <= "z" for c in core)
    letters = upper or lower or any(c.isalpha() for c in core)
    at = "@" in core
    dotted = bool(_DOTTED.fullmatch(core)) and core.count(".") == 3
    quad = dotted and all(len(x) <= 3 and int(x) <= 255 for x in core.split("."))
    found = [0, 1 + min(n, 4) // 2 if n < 5 else 4 if n < 7 else 5 if n == 7 else 6 if n < 12 else 7 if n < 16 else 8 if n < 20 else 9]
    mixed = letters and n and not at and not core[0] in "/#"
    checks = (
        at, at and bool(_DOMAIN.search(core)), dotted, quad, n >= 16 and n < 20 and not letters and luhn(digits), letters and not at, "_" in core, token.startswith("+"), token.startswith("(") and token.endswith(")") and n <= 4,
        "-" in core and not letters, core.count("-") == 1 and n == 7 and not letters, "/" in core or ":" in core, "," in core,
        mixed and size < 8, mixed and 8 <= size < 16, mixed and 16 <= size < 32, mixed and size >= 32, mixed and upper and lower, mixed and all(c in "0123456789abcdefABCDEF" for c in core), mixed and len(set(core)) * 2 >= min(size, 20),
        mixed and size >= 16 and all(c.isalnum() and c.isascii() or c in "-_=+/." for c in core), core.count(".") >= 2 and not dotted, bool(head), "://" in core or core.startswith("www."),
    )
    found += [10 + i for i, on in enumerate(checks) if on]
    context = before[max(before.rfind("\n"), before.rfind("\r")) + 1 :] + head
    words = _WORD.findall(context)[-3:]
    for distance, w in enumerate(reversed(words)):
        kind = _CUE_KIND.get(w.lower())
        if kind is not None:
            found.append(SHAPES + kind + len(CUES) * (distance > 0))
    if context.rstrip(" \t\"'`").endswith(("=", ":")):
        found.append(N_FEATURES - 1)
    return sorted(set(found))


def _keys(token: str) -> list[str]:
    """What links a token with others that are alike."""
    if "@" in token:
        return ["@" + token.strip(_QUOTES).lower()]
    a, b = value_of(token)
    value = token[a:b]
    digits = _NOT_DIGIT.sub("", value)
    # letters may stand before or after the digits (tel:555-6532), not between them
    if len(digits) < 6 or any(c.isalpha() for c in value[value.index(digits[0]) : value.rindex(digits[-1])]):
        return []
    return [digits, "~" + digits[-7:]] if len(digits) >= 7 else [digits]


def _same_value(token: str) -> list[str]:
    """The key of a value that mixes letters and digits: only the very same value is tied to it."""
    a, b = value_of(token)
    value = token[a:b]
    return ["=" + value] if b - a >= 8 and "@" not in value and any(c.isalpha() for c in value) and any(c.isdigit() for c in value) else []


class Graph:
    """Nodes and edges of many documents. ``clamp``: label index of a node or -1."""

    def __init__(self) -> None:
        self.spans: list[tuple[int, int]] = []
        self.feats: list[list[int]] = []
        self.clamp: list[int] = []
        self.edges: list[tuple[int, int, int]] = []  # (i, j, 0 chain | 1 skip, i the hub)
        self.words: list[tuple[bool, bool]] = []  # a token observed as O stands before, after
        self.offsets = [0]

    def add(self, text: str, base: list[tuple[str, int, int]]) -> None:
        first, alike = len(self.spans), {}
        covered = sorted((a, b, 1 + KINDS.index(k)) for k, a, b in base)
        reach, far = [], 0  # the furthest end so far, for overlapping spans of different kinds
        for _, b, _ in covered:
            far = max(far, b)
            reach.append(far)
        starts = [a for a, _, _ in covered]
        for start, end in _nodes(text):
            here, token = len(self.spans), text[start:end]
            kind, i = -1, bisect_left(starts, end) - 1
            while i >= 0 and reach[i] > start:
                if covered[i][1] > start:
                    kind = covered[i][2]
                    break
                i -= 1
            self.spans.append((start, end))
            self.feats.append(_features(token, text[max(0, start - LOOK_BACK) : start]))
            self.clamp.append(kind)
            gap = text[self.spans[here - 1][1] if here > first else 0 : start]
            apart = bool(gap) and not gap.isspace()  # words between, so no edge
            if here > first and not apart:
                self.edges.append((here - 1, here, 0))
            if here > first:
                self.words[-1] = (self.words[-1][0], apart)
            self.words.append((apart, False))
            for k in _keys(token) + _same_value(token):
                alike.setdefault(k, []).append(here)
        # all tokens of a key are tied to one of them, a clamped one if there is one: two hops at most, however many repeats
        tied = set()
        for nodes in alike.values():
            hub = next((n for n in nodes if self.clamp[n] >= 0), nodes[0])
            tied.update((hub, n) for n in nodes if n != hub and (n, hub) not in tied)
        self.edges += [(hub, n, 1) for hub, n in sorted(tied)]
        if len(self.spans) > first:
            rest = text[self.spans[-1][1] :]
            self.words[-1] = (self.words[-1][0], bool(rest) and not rest.isspace())
        self.offsets.append(len(self.spans))

    def arrays(self):
        x = np.zeros((len(self.feats), N_FEATURES), np.float64)
        rows = np.repeat(np.arange(len(self.feats)), [len(f) for f in self.feats])
        x[rows, [i for f in self.feats for i in f]] = 1
        e = np.array(self.edges, np.int64).reshape(-1, 3)
        return x, np.array(self.clamp, np.int64), e, np.array(self.words, np.float64).reshape(-1, 2)


def beliefs(x, clamp, edges, words, unary_w, pair_w, rounds: int = 8):
    """Node marginals (n, L) and edge marginals (m, L, L) after loopy belief propagation.

    ``words``: whether a token that is observed as O stands before and after each node.
    """
    unary = x @ unary_w + words[:, :1] * pair_w[0][0] + words[:, 1:] * pair_w[0][:, 0]
    fixed = clamp >= 0
    unary[fixed] = -30.0
    unary[np.flatnonzero(fixed), clamp[fixed]] = 0.0
    m = len(edges)
    src, dst = np.concatenate([edges[:, 0], edges[:, 1]]), np.concatenate([edges[:, 1], edges[:, 0]])
    table = np.concatenate([pair_w[edges[:, 2]], pair_w[edges[:, 2]].transpose(0, 2, 1)])
    back = np.concatenate([np.arange(m) + m, np.arange(m)])
    messages = np.zeros((2 * m, L))

    def gathered():
        return unary + np.stack([np.bincount(dst, messages[:, i], len(unary)) for i in range(L)], 1)

    for _ in range(rounds if m else 0):
        total = gathered()
        new = (total[src] - messages[back])[:, :, None] + table
        top = new.max(1, keepdims=True)
        new = np.log(np.exp(new - top).sum(1)) + top[:, 0]
        new -= new.max(1, keepdims=True)
        messages = 0.5 * messages + 0.5 * new
    total = gathered()
    node = np.exp(total - total.max(1, keepdims=True))
    node /= node.sum(1, keepdims=True)
    i, j = edges[:, 0], edges[:, 1]
    pair = (total[i] - messages[m:])[:, :, None] + (total[j] - messages[:m])[:, None, :] + table[:m]
    pair = np.exp(pair - pair.max((1, 2), keepdims=True)) if m else np.zeros((0, L, L))
    pair /= pair.sum((1, 2), keepdims=True)
    return node, pair


def _made_up(rng: random.Random) -> tuple[str, list[tuple[int, int, str]]]:
    """A generated document and its labelled spans: full mentions, later short mentions, assignments, look-alikes."""
    text, spans = "", []
    pick, letters = rng.choice, "abcdefghijklmnopqrstuvwxyz"
    of = lambda alphabet, n: "".join(pick(alphabet) for _ in range(n))
    digits = lambda n: of("0123456789", n)
    word = lambda: of(letters, rng.randint(2, 9))

    def card(ok: bool) -> str:
        while luhn(d := pick("3456") + digits(15)) != ok:
            pass
        return d

    def secret() -> str:
        while True:
            s = pick((
                lambda: of("0123456789abcdef", pick((16, 24, 32, 40, 48, 64))), lambda: of(letters + letters.upper() + "0123456789", rng.randint(12, 48)),
                lambda: of(letters + letters.upper() + "0123456789+/", rng.randint(20, 44)) + pick(("", "=", "==")), lambda: word()[:3] + "_" + of(letters + "0123456789", rng.randint(16, 30)),
                lambda: of(letters + letters.upper(), rng.randint(4, 7)) + digits(rng.randint(2, 4)) + of("!$%*", rng.randint(0, 2)), lambda: "-".join(of("0123456789abcdef", n) for n in (8, 4, 4, 4, 12)),
            ))()
            if any(c.isdigit() for c in s) and any(c.isalpha() for c in s):
                return s

    def put(s: str, kind: str = "", before: str = "", after: str = "") -> None:
        nonlocal text
        text += before
        if kind:
            spans.append((len(text), len(text) + len(s), kind))
        text += s + after + pick((" ", " ", " ", ", ", "\n"))

    def assigned(value: str, names, kind: str) -> None:
        name, quote = pick(names), pick(("", "\"", "'"))
        name = pick((name, name.upper(), f"{word()}_{name}", name.title()))
        put(value, kind, name + pick(("=", " = ", ": ", ":", " := ")) + quote, quote + pick(("", "", ";")))

    phone, mail = (digits(3), digits(3), digits(4)), f"{word()}{pick(('.', '_', ''))}{word()}@{word()}.{pick(('com', 'org', 'net', 'io'))}"
    number, hidden = card(True), secret()
    for _ in range(rng.randint(20, 45)):
        k = rng.random()
        if k < 0.45:
            put(" ".join(word() for _ in range(rng.randint(1, 4))))
        elif k < 0.51:
            put(f"+{pick('123456789')} ({phone[0]}) {phone[1]}-{phone[2]}", "phone", pick(("", "", "call ", "Tel: ", "mobile ")))
            if rng.random() < 0.4:
                put(number, "card")
        elif k < 0.55:
            if any(s[2] == "phone" for s in spans):
                put(pick((f"({phone[0]}) {phone[1]}-{phone[2]}", f"{phone[1]}-{phone[2]}")), "phone")
            else:
                put("+" + pick("123456789") + digits(1) + " " + digits(3) + " " + digits(7), "phone")
        elif k < 0.58:
            put(pick((f"({digits(3)}) {digits(3)}-{digits(4)}", f"{digits(3)}-{digits(3)}-{digits(4)}", digits(10))), "phone", pick(("phone ", "Tel: ", "call me at ", "fax: ", "mobile: ")))
        elif k < 0.63:
            put(mail, "email", pick(("", "email ", "contact ")))
        elif k < 0.68:
            put(".".join(str(rng.randint(0, 255)) for _ in range(4)), "ip", pick(("", "host ", "ip ")))
        elif k < 0.73:
            put(pick((number, " ".join(number[i : i + 4] for i in (0, 4, 8, 12)))), "card", pick(("", "card ", "Visa ")))
        elif k < 0.79:
            assigned(hidden if rng.random() < 0.5 else secret(), CUES["secret"], "secret")
        elif k < 0.81 and any(text[a:b] == hidden for a, b, _ in spans):
            put(hidden, "secret")  # a later mention, without a cue
        elif k < 0.85:
            assigned(pick((of("0123456789abcdef", 40), of("0123456789abcdef", 32), digits(6), f"{digits(1)}.{digits(2)}.{digits(1)}", f"{word()}{digits(2)}", f"{digits(4)}-{digits(2)}-{digits(2)}")), CUES[""], "")
        else:
            put(pick((
                str(rng.randint(0, 2050)), card(False), digits(7), digits(10), f"{digits(3)}-{digits(4)}", f"({digits(2)})", f"v{digits(1)}.{digits(1)}.{digits(1)}", f"{digits(2)}:{digits(2)}", "@" + word(), f'"{word()}{digits(2)}"',
                of("0123456789abcdef", 40), f"https://{word()}.org/{word()}/{digits(5)}", f"{digits(2)},{digits(2)}", f"{digits(2)}.{digits(2)}", ".".join(str(rng.randint(256, 999)) for _ in range(4)), f"{word()}{digits(2)}@{word()}", f"{digits(2)}/{digits(2)}/{digits(4)}",
                f"{word()}{digits(3)}", f"{word()}-{digits(2)}", f"{word()}_{digits(4)}.txt", f"x{digits(3)}={digits(2)}", f"{digits(1)}{pick(('st', 'nd', 'th', 'kg', 'mm'))}",
            )))
    return text, spans


@lru_cache(maxsize=4)
def train(documents: int = 180, steps: int = 60, seed: int = 11):
    """(unary weights, pair weights) of the field."""
    rng = random.Random(seed)
    graph, gold = Graph(), []
    for _ in range(documents):
        text, spans = _made_up(rng)
        before = len(graph.spans)
        graph.add(text, [])
        for a, b in graph.spans[before:]:
            gold.append(next((LABELS.index(k) for s, e, k in spans if s < b and a < e), 0))
    x, clamp, edges, words = graph.arrays()
    gold = np.array(gold)
    seen = np.zeros((len(gold), L))
    seen[np.arange(len(gold)), gold] = 1
    unary_w, pair_w = np.zeros((N_FEATURES, L)), np.zeros((2, L, L))
    speed_u, speed_p = np.full_like(unary_w, 1e-8), np.full_like(pair_w, 1e-8)
    for _ in range(steps):
        node, pair = beliefs(x, clamp, edges, words, unary_w, pair_w)
        grad_u = x.T @ (seen - node) / len(gold) - 2e-4 * unary_w
        grad_p = np.zeros_like(pair_w)
        for kind in (0, 1):
            own = edges[:, 2] == kind
            e = edges[own]
            grad_p[kind] += np.bincount(gold[e[:, 0]] * L + gold[e[:, 1]], minlength=L * L).reshape(L, L)
            grad_p[kind] = grad_p[kind] - pair[own].sum(0)
            if not kind:  # edges with tokens observed as O
                grad_p[0][0] += words[:, 0] @ (seen - node)
                grad_p[0][:, 0] += words[:, 1] @ (seen - node)
            grad_p[kind] = grad_p[kind] / len(gold) - 2e-4 * pair_w[kind]
        speed_u += grad_u**2
        speed_p += grad_p**2
        unary_w += 0.3 * grad_u / np.sqrt(speed_u)
        pair_w += 0.3 * grad_p / np.sqrt(speed_p)
    return unary_w, pair_w


def find_spans(texts: list[str], weights, threshold: float = 0.8) -> list[list[tuple[str, int, int, bool]]]:
    """(kind, start, end, is_base) of each text, by kind as listed, then start."""
    graph, bases = Graph(), []
    for text in texts:
        base = base_spans(text)
        bases.append(base)
        graph.add(text, base)
    out = [[(k, a, b, True) for k, a, b in base] for base in bases]
    if graph.spans:
        x, clamp, edges, words = graph.arrays()
        node, _ = beliefs(x, clamp, edges, words, *weights)
        label, sure = node.argmax(1), node.max(1) >= threshold
        added = np.flatnonzero((label > 0) & sure & (clamp < 0))
        rows = np.searchsorted(graph.offsets, added, "right") - 1
        last = None
        for n, r in zip(added.tolist(), rows.tolist(), strict=True):
            text, (a, b) = texts[r], graph.spans[n]
            begin, end = value_of(text[a:b])
            a, b = a + begin, a + end
            if a >= b:
                continue
            kind = LABELS[label[n]]
            if last and last[:3] == (r, n - 1, kind) and not text[out[r][-1][2] : a].strip(_SPACE):
                out[r][-1] = (kind, out[r][-1][1], b, False)
            else:
                out[r].append((kind, a, b, False))
            last = (r, n, kind)
    for spans in out:
        if len(spans) > 1:
            spans.sort(key=lambda s: (LABELS.index(s[0]), s[1], s[2]))
    return out


SPAN = T.StructType().add("kind", "string").add("begin", "long").add("end", "long").add("base", "boolean")


def detect(docs: DataFrame, text_col: str = "text", keep: list[str] | None = None, threshold: float = 0.8, redact: bool = False, out: str = "pii_spans") -> DataFrame:
    """``keep`` columns (all but the text) of ``docs`` with the spans in ``out``; with ``redact`` the text is kept, each span replaced by its kind."""
    keep = [c for c in docs.columns if c != text_col] if keep is None else keep
    if out in keep:
        raise ValueError(f"the input has a column {out!r}; name the added one otherwise")
    weights = train()
    spans_type = pa.list_(pa.struct([("kind", pa.string()), ("begin", pa.int64()), ("end", pa.int64()), ("base", pa.bool_())]))

    def run(batches):
        for rows, _, _ in text_chunks(batches, text_col):
            raw = rows.column(rows.schema.get_field_index(text_col)).to_pylist()
            found = find_spans([t or "" for t in raw], weights, threshold)
            columns = [rows.column(rows.schema.get_field_index(c)) for c in keep]
            if redact:
                columns.append(pa.array([redacted(t, s) if s else t for t, s in zip(raw, found, strict=True)], pa.string()))
            columns.append(pa.array([[dict(zip(("kind", "begin", "end", "base"), s, strict=True)) for s in x] for x in found], spans_type))
            yield pa.RecordBatch.from_arrays(columns, keep + [text_col] * redact + [out])

    fields = [*docs.select(*keep).schema.fields, *[T.StructField(text_col, T.StringType())] * redact, T.StructField(out, T.ArrayType(SPAN))]
    return docs.select(*keep, text_col).mapInArrow(run, T.StructType(fields))


def redacted(text: str, spans: list[tuple[str, int, int, bool]]) -> str:
    """The text with each span replaced by ``<kind>``; overlapping spans are replaced together, by the first one's kind."""
    out, at = [], 0
    for kind, a, b, _ in sorted(spans, key=lambda s: (s[1], -s[2])):
        if a >= at:
            out += [text[at:a], f"<{kind}>"]
        at = max(at, b)
    return "".join(out) + text[at:]


def _is(kind: str):
    return lambda s: s["kind"] == kind


def pii_report(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, n_email, n_ip, n_card, n_phone of base spans, base_sha256, spans)."""
    found = detect(docs, text_col, keep=[id_col])
    spans = F.col("pii_spans")
    name = lambda s: F.concat_ws(":", s["kind"], s["begin"].cast("string"), s["end"].cast("string"))
    base = F.filter(spans, lambda s: s["base"])
    return found.select(
        F.col(id_col), *(F.size(F.filter(base, _is(k))).cast("long").alias(f"n_{k}") for k in KINDS),
        F.sha2(F.array_join(F.transform(base, name), ","), 256).alias("base_sha256"), F.array_join(F.transform(spans, name), ",").alias("spans"),
    )
