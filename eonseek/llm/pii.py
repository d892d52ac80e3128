"""Personal data and secrets by a character BiLSTM with CRF transitions, trained in numpy from labelled spans."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ._text import slim

KINDS = ("EMAIL", "PHONE", "CARD", "IP", "SECRET")
TAGS = len(KINDS) + 1  # 0: outside
HIDDEN, STEPS, TRAIN_CHARS, TRAIN_WINDOW, TRAIN_BATCH, SEED = 12, 700, 600_000, 80, 96, 7
WINDOW, OVERLAP, ROWS = 512, 64, 512
SCHEMA = "doc_id long, start int, end int, kind string"

#: Character classes: ASCII one by one, white space, letters and others beyond ASCII.
_TABLE = np.full(0x110000, 98, dtype=np.uint8)
_TABLE[32:127] = np.arange(1, 96)
_TABLE[[9, 10, 11, 12, 13, 0x85, 0xA0]] = 96
_TABLE[[c for c in range(128, 0x3000) if chr(c).isalpha()]] = 97
_TABLE[0x3000:0xA000] = 97
SYMBOLS = 99


def codes(text: str) -> np.ndarray:
    return _TABLE[np.frombuffer(text.encode("utf-32-le", "surrogatepass"), dtype=np.uint32)]


# ---------------------------------------------------------------- labelled spans


class Writer:
    """Sentences of invented words with labelled spans among numbers, versions, dates and addresses that are none."""

    def __init__(self, seed: int):
        self.r = np.random.default_rng(seed)
        v, c = "aeiouáéíóúäöüèêàç", "bcdfghjklmnpqrstvwxyzñß"
        rare = [a + b for a in c for b in v] + [b + a for a in c for b in "aeiou"]
        # The commonest letter groups of a few languages, which running text consists of.
        common = """th he in er an re nd on en at ou ed ha to or it is hi es ng st ar te se me ea ti ha as of ve le wh sh ble ing tion ly ment ness
        sch ch ei ie ge be un der den das ung heit keit lich ver ein zu pf tz ß ä ö ü ent eau eux oi ai qu que ai ier ré è ê ç elle oir aux pa vi
        ción os la el ar do ra ñ ll rr mente ado ita ie ue je ó í ga za sta bo mi se""".split()
        self.syllables = rare + common * 14

    def pick(self, options):
        return options[int(self.r.integers(len(options)))]

    def chars(self, alphabet: str, n: int) -> str:
        return "".join(alphabet[i] for i in self.r.integers(len(alphabet), size=n))

    def digits(self, n: int) -> str:
        return self.chars("0123456789", n)

    def word(self) -> str:
        w = "".join(self.pick(self.syllables) for _ in range(1 + min(9, int(self.r.exponential(2.2)))))
        x = self.r.random()
        return w.capitalize() if x < 0.15 else w.upper() if x < 0.22 else w

    def plain(self) -> str:
        x = self.r.random()
        if x < 0.80:
            return self.word() + self.pick(["", "", "", "", ",", ".", ".\n", "!!", "***", "%%%", "$$$", "###", "&&&", ":", ";", " |"])
        d = self.digits
        return self.pick(
            [
                lambda: self.pick("123456789") + "." + self.digits(1),
                lambda: "version " + d(1) + "." + d(1) + "." + d(1),
                lambda: self.pick(["19", "20"]) + d(2),
                lambda: d(int(self.r.integers(1, 6))),
                lambda: f"20{d(2)}-0{self.pick('123456789')}-{self.pick('12')}{d(1)}",
                lambda: f"{self.pick('12')}{d(1)}:{self.pick('012345')}{d(1)}",
                lambda: f"${d(2)}.{d(2)}",
                lambda: d(2) + "%",
                lambda: "www." + self.word().lower() + self.pick([".com", ".org", ".net"]),
                lambda: "https://" + self.word().lower() + ".example.com/" + self.word().lower() + "?id=" + d(3),
                lambda: self.pick(["token", "password", "the token is", "key", "secret", "e-mail", "phone", "@", "+", "=", '"', "(", ")"]),
                lambda: d(3) + "," + d(3),
                lambda: self.pick(["No. ", "p. ", "Nr. ", "§ "]) + d(3),
                lambda: self.word() + "_" + self.word() + "-" + self.word(),
                lambda: f"Version {d(1)}.{d(1)}." + self.pick(["", "\n"]),
                lambda: f"CC BY-NC {d(1)}.{d(1)}.\n",
            ]
        )()

    def private(self) -> tuple[str, str, int]:
        """(text before the span, the span, its tag)"""
        k, d = int(self.r.integers(len(KINDS))), self.digits
        kind = KINDS[k]
        low = "abcdefghijklmnopqrstuvwxyz"
        if kind == "EMAIL":
            local = self.chars(low, int(self.r.integers(2, 10))) + self.pick(["", "." + d(2), "_" + self.chars(low, 4), "." + self.chars(low, 5), d(2), "+" + self.chars(low, 3), "-" + self.chars(low, 4)])
            host = self.chars(low, int(self.r.integers(3, 8))) + self.pick(["", d(1)]) + self.pick(["", ".example", "." + self.chars(low, 4)]) + self.pick([".com", ".org", ".net", ".de", ".fr", ".es", ".io", ".co.uk"])
            return "", local + "@" + host, k + 1
        if kind == "PHONE":
            return "", self.pick([f"+1 ({d(3)}) {d(3)}-{d(4)}", f"({d(3)}) {d(3)}-{d(4)}", f"{d(3)}-{d(3)}-{d(4)}", f"+{d(2)} {d(3)} {d(3)} {d(4)}", f"+1 ({d(3)}) 555-{d(4)}", f"+1-{d(3)}-{d(3)}-{d(4)}", f"+{d(2)} {d(2)} {d(4)} {d(4)}"]), k + 1
        if kind == "CARD":
            return "", self.pick([self.pick("3456") + d(15), self.pick("45") + d(15), f"4{d(3)} {d(4)} {d(4)} {d(4)}", f"5{d(3)}-{d(4)}-{d(4)}-{d(4)}", "3" + d(14)]), k + 1
        if kind == "IP":
            return "", ".".join(str(int(x)) for x in self.r.integers(1, 256, size=4)), k + 1
        value = self.pick([lambda: self.chars("0123456789abcdef", int(self.r.choice([16, 18, 20, 32, 40, 64]))), lambda: self.chars("0123456789abcdef", int(self.r.choice([18, 40]))), lambda: self.chars("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789", int(self.r.integers(12, 41))), lambda: "AKIA" + self.chars("ABCDEFGHIJKLMNOPQRSTUVWXYZ234567", 16), lambda: "sk-" + self.chars(low + "0123456789", 32)])()
        if value.startswith(("AKIA", "sk-")):
            return self.pick(["", "", "key="]), value, k + 1
        return self.pick(['token = "', "password=", "password: ", "secret=", "api_key=", "apikey: ", "token=", "passwd=", 'secret = "']), value, k + 1

    def stream(self, size: int) -> tuple[np.ndarray, np.ndarray]:
        """Codes and tags of a text of at least that size."""
        parts, tags, length = [], [], 0
        while length < size:
            if self.r.random() < 0.08:
                before, span, tag = self.private()
                after = ('"' if before.endswith('"') else "") + self.pick(["", "", "", "", "", ".", ",", "\n"]) + " "
            else:
                before, span, tag, after = self.plain(), "", 0, self.pick([" ", " ", " ", " ", " ", " ", "\n"])
            parts += [before, span, after]
            tags += [np.zeros(len(before), np.uint8), np.full(len(span), tag, np.uint8), np.zeros(len(after), np.uint8)]
            length += len(before) + len(span) + len(after)
        return codes("".join(parts)), np.concatenate(tags)


# ---------------------------------------------------------------- the network


@dataclass
class Net:
    """Both directions along the first axis; gates in the order input, forget, output (halved), cell."""

    table: np.ndarray  # 2, SYMBOLS, 4H: input weights and bias of each character
    inner: np.ndarray  # 2, H, 4H
    out: np.ndarray  # 2H, TAGS
    bias: np.ndarray  # TAGS
    trans: np.ndarray  # TAGS, TAGS: from, to

    def parts(self) -> list[np.ndarray]:
        return [self.table, self.inner, self.out, self.bias, self.trans]


def new_net(hidden: int, seed: int) -> Net:
    r = np.random.default_rng(seed)
    table = r.normal(0, 0.3, (2, SYMBOLS, 4 * hidden))
    table[:, :, hidden : 2 * hidden] += 0.5
    return Net(*(x.astype(np.float32) for x in (table, r.normal(0, 0.5 / np.sqrt(hidden), (2, hidden, 4 * hidden)), r.normal(0, 0.3, (2 * hidden, TAGS)), np.zeros(TAGS), np.zeros((TAGS, TAGS)))))


def slope(x: np.ndarray) -> np.ndarray:
    """Derivative of clipping to [-1, 1], the network's activation: a sigmoid shape at the price of one vector operation."""
    return (np.abs(x) < 1).astype(np.float32)


def run_lstm(net: Net, ids: np.ndarray, keep: bool = False) -> tuple[np.ndarray, list]:
    """Hidden states (T, 2, H, B), in reading order of each direction; ids is (T, B).  Gates are rows, so each is contiguous."""
    steps, rows = ids.shape
    h_size = net.inner.shape[1]
    both = np.stack([ids, ids[::-1]], axis=1)
    inner = np.ascontiguousarray(net.inner.transpose(0, 2, 1))
    hs = np.empty((steps, 2, h_size, rows), dtype=np.float32)
    h, c = np.zeros((2, h_size, rows), np.float32), np.zeros((2, h_size, rows), np.float32)
    z, row = np.empty((2, 4 * h_size, rows), np.float32), np.empty((rows, 4 * h_size), np.float32)
    tc, u = np.empty((2, h_size, rows), np.float32), np.empty((2, h_size, rows), np.float32)
    trace = []
    for t in range(steps):
        np.matmul(inner, h, out=z)
        for d in (0, 1):
            np.take(net.table[d], both[t, d], axis=0, out=row, mode="clip")
            z[d] += row.T
        slopes = slope(z) if keep else None
        np.clip(z, -1, 1, out=z)
        gates = z[:, : 3 * h_size]
        gates *= np.float32(0.5)
        gates += np.float32(0.5)
        cell = z[:, 3 * h_size :]
        before = c.copy() if keep else c
        np.multiply(z[:, :h_size], cell, out=u)
        c *= z[:, h_size : 2 * h_size]
        c += u
        np.clip(c, -1, 1, out=tc)
        if keep:
            trace.append((h.copy(), before, z.copy(), slopes, tc.copy(), slope(c)))
        h = hs[t]
        np.multiply(z[:, 2 * h_size : 3 * h_size], tc, out=h)
    return hs, trace


def emissions(net: Net, hs: np.ndarray) -> np.ndarray:
    """(T, TAGS, B) from both directions' states."""
    h_size = hs.shape[2]
    out = np.matmul(np.ascontiguousarray(net.out[:h_size].T), hs[:, 0])
    out += np.matmul(np.ascontiguousarray(net.out[h_size:].T), hs[::-1, 1])
    out += net.bias[:, None]
    return out


def _lse(x: np.ndarray, axis: int) -> np.ndarray:
    m = x.max(axis=axis, keepdims=True)
    return (m + np.log(np.exp(x - m).sum(axis=axis, keepdims=True))).squeeze(axis)


def crf_loss(emit: np.ndarray, trans: np.ndarray, gold: np.ndarray) -> tuple[float, np.ndarray, np.ndarray]:
    """Mean negative log likelihood of the gold paths with its gradients for emissions and transitions."""
    steps, rows, tags = emit.shape
    alpha, beta = np.empty_like(emit), np.zeros_like(emit)
    alpha[0] = emit[0]
    for t in range(1, steps):
        alpha[t] = _lse(alpha[t - 1][:, :, None] + trans, 1) + emit[t]
    for t in range(steps - 2, -1, -1):
        beta[t] = _lse(trans + (emit[t + 1] + beta[t + 1])[:, None, :], 2)
    logz = _lse(alpha[-1], 1)
    d_emit = np.exp(alpha + beta - logz[None, :, None])
    pair = np.exp(alpha[:-1][:, :, :, None] + trans + (emit[1:] + beta[1:])[:, :, None, :] - logz[None, :, None, None])
    d_trans = pair.sum((0, 1))
    b = np.arange(rows)
    score = sum(emit[t, b, gold[t]] for t in range(steps))
    for t in range(steps):
        d_emit[t, b, gold[t]] -= 1
    score = score + sum(trans[gold[t - 1], gold[t]] for t in range(1, steps))
    np.subtract.at(d_trans, (gold[:-1].ravel(), gold[1:].ravel()), 1)
    n = steps * rows
    return float((logz - score).sum() / n), d_emit / n, d_trans / n


def gradients(net: Net, ids: np.ndarray, gold: np.ndarray) -> tuple[float, list[np.ndarray]]:
    hs, trace = run_lstm(net, ids, keep=True)
    steps, _, h_size, rows = hs.shape
    loss, d_emit, d_trans = crf_loss(emissions(net, hs).transpose(0, 2, 1), net.trans, gold)
    d_emit = np.ascontiguousarray(d_emit.transpose(0, 2, 1), dtype=np.float32)
    d_out = np.concatenate([np.matmul(hs[:, 0], d_emit.transpose(0, 2, 1)).sum(0), np.matmul(hs[::-1, 1], d_emit.transpose(0, 2, 1)).sum(0)])
    d_hs = np.stack([np.matmul(net.out[:h_size], d_emit), np.matmul(net.out[h_size:], d_emit)[::-1]], axis=1)
    d_table, d_inner = np.zeros_like(net.table), np.zeros_like(net.inner)
    dh_next, dc_next = np.zeros((2, h_size, rows), np.float32), np.zeros((2, h_size, rows), np.float32)
    dz_all = np.empty((steps, 2, 4 * h_size, rows), np.float32)
    for t in range(steps - 1, -1, -1):
        h, c, z, slopes, tc, c_slope = trace[t]
        i, f, o, cell = (z[:, k * h_size : (k + 1) * h_size] for k in range(4))
        dh = d_hs[t] + dh_next
        dc = dc_next + dh * o * c_slope
        dz = dz_all[t]
        dz[:, :h_size] = dc * cell * 0.5
        dz[:, h_size : 2 * h_size] = dc * c * 0.5
        dz[:, 2 * h_size : 3 * h_size] = dh * tc * 0.5
        dz[:, 3 * h_size :] = dc * i
        dz *= slopes
        d_inner += np.matmul(h, dz.transpose(0, 2, 1))
        dh_next = np.matmul(net.inner, dz)
        dc_next = dc * f
    for d, seq in ((0, ids), (1, ids[::-1])):
        np.add.at(d_table[d], seq.ravel(), dz_all[:, d].transpose(0, 2, 1).reshape(-1, 4 * h_size))
    return loss, [d_table, d_inner, d_out, d_emit.sum((0, 2)), d_trans.astype(np.float32)]


@lru_cache(maxsize=4)
def train(hidden: int = HIDDEN, steps: int = STEPS, seed: int = SEED) -> Net:
    """Adam on windows of freshly written labelled text; deterministic, once per process."""
    writer, net = Writer(seed), new_net(hidden, seed)
    first, second = [np.zeros_like(p) for p in net.parts()], [np.zeros_like(p) for p in net.parts()]
    text, tags = writer.stream(TRAIN_CHARS)
    pick, span = np.random.default_rng(seed + 1), np.arange(TRAIN_WINDOW)[:, None]
    for step in range(1, steps + 1):
        at = pick.integers(len(text) - TRAIN_WINDOW, size=TRAIN_BATCH) + span
        ids, gold = text[at], tags[at].astype(np.int64)
        _, grads = gradients(net, ids, gold)
        norm = float(np.sqrt(sum((g.astype(np.float64) ** 2).sum() for g in grads)))
        scale = min(1.0, 1.0 / max(norm, 1e-9))
        rate = 0.02 * min(1.0, step / 30) * (0.5 * (1 + np.cos(np.pi * step / steps)) + 0.01)
        for p, g, m, v in zip(net.parts(), grads, first, second, strict=True):
            g = g * np.float32(scale)
            m += np.float32(0.1) * (g - m)
            v += np.float32(0.005) * (g * g - v)
            p -= (rate * (m / (1 - 0.9**step)) / (np.sqrt(v / (1 - 0.995**step)) + 1e-8)).astype(np.float32)
    return net


# ---------------------------------------------------------------- decoding


def viterbi(emit: np.ndarray, trans: np.ndarray) -> np.ndarray:
    """Best paths (T, B) of emissions (T, TAGS, B)."""
    steps, tags, rows = emit.shape
    back = np.zeros((steps, tags, rows), dtype=np.uint8)
    score = emit[0].copy()
    for t in range(1, steps):
        best = score[0] + trans[0][:, None]
        for y in range(1, tags):
            via = score[y] + trans[y][:, None]
            better = via > best
            back[t][better] = y
            np.maximum(best, via, out=best)
        best += emit[t]
        score = best
    path = np.empty((steps, rows), dtype=np.uint8)
    path[-1] = score.argmax(0)
    b = np.arange(rows)
    for t in range(steps - 1, 0, -1):
        path[t - 1] = back[t, path[t], b]
    return path


def outside_bound(trans: np.ndarray) -> np.ndarray:
    """For each tag the lead of "outside" that makes it the better choice at a place whatever the neighbours are."""
    out = np.empty(TAGS, dtype=np.float32)
    for y in range(TAGS):
        out[y] = max(0.0, float((trans[:, y][:, None] + trans[y][None, :] - trans[:, 0][:, None] - trans[0][None, :]).max()), float((trans[:, y] - trans[:, 0]).max()), float((trans[y] - trans[0]).max()))
    return out


def tag_windows(net: Net, ids: np.ndarray) -> np.ndarray:
    """Best tags (T, B) of windows that "outside" precedes and follows.

    Where outside leads by more than its bound, the best path passes through it, so such places cut a window
    into stretches that are searched by themselves: most text needs no search, and the result is the same.
    """
    emit = emissions(net, run_lstm(net, ids)[0])
    steps, tags, rows = emit.shape
    bound = outside_bound(net.trans)
    lead = emit[:, 1] + bound[1]
    for y in range(2, tags):
        np.maximum(lead, emit[:, y] + bound[y], out=lead)
    doubt = np.zeros((rows, steps + 2), dtype=np.int8)
    doubt[:, 1:-1] = (lead >= emit[:, 0]).T
    edge = np.diff(doubt, axis=1)
    row, start = np.nonzero(edge == 1)
    stop = np.nonzero(edge == -1)[1]
    out = np.zeros((rows, steps), dtype=np.uint8)
    order = np.argsort(stop - start, kind="stable")
    for i in range(0, len(order), 2048):
        pick = order[i : i + 2048]
        r, a, n = row[pick], start[pick], (stop - start)[pick]
        at = np.arange(int(n[-1]) + 2)[:, None]
        inside = (at > 0) & (at <= n)
        got = emit[np.clip(a + at - 1, 0, steps - 1), :, r].transpose(0, 2, 1).copy()
        got[:, 0][~inside] = 0
        got[:, 1:].transpose(0, 2, 1)[~inside] = -1e9
        path = viterbi(got, net.trans)
        t, k = np.nonzero(inside)
        out[r[k], a[k] + t - 1] = path[t, k]
    return out.T


def tag_texts(net: Net, texts: list[str], window: int = WINDOW, overlap: int = OVERLAP) -> list[np.ndarray]:
    """A tag for each character of each text: overlapping windows over all of it, each place taken from the window in which it lies deeper."""
    coded = [codes(t) for t in texts]
    stride, margin = window - overlap, overlap // 2
    place: list[tuple[int, int]] = [(d, at) for d, c in enumerate(coded) for at in range(0, max(len(c) - overlap, 1) if len(c) else 0, stride)]
    out = [np.zeros(len(c), dtype=np.uint8) for c in coded]
    # Windows of like lengths go together, so that short texts aren't padded to whole windows.
    place.sort(key=lambda p: min(window, len(coded[p[0]]) - p[1]))
    for i in range(0, len(place), ROWS):
        part = place[i : i + ROWS]
        steps = max(min(window, len(coded[d]) - at) for d, at in part)
        ids = np.full((len(part), steps), 96, dtype=np.uint8)
        for row, (d, at) in enumerate(part):
            piece = coded[d][at : at + steps]
            ids[row, : len(piece)] = piece
        tags = tag_windows(net, np.ascontiguousarray(ids.T))
        for row, (d, at) in enumerate(part):
            lo, hi = (at + margin if at else 0), min(len(coded[d]), at + window - margin if at + window < len(coded[d]) else at + window)
            out[d][lo:hi] = tags[lo - at : hi - at, row]
    return out


def plausible(kind: str, value: str) -> bool:
    """Whether a span has what every labelled example of its kind has: characters without which a run of tags is noise."""
    if kind == "EMAIL":
        return "@" in value
    if kind == "SECRET":
        return len(value) >= 8 and not any(c.isspace() for c in value)
    return sum(c.isdigit() for c in value) >= (4 if kind == "IP" else 7)


def spans(tags: np.ndarray, text: str) -> list[tuple[int, int, str]]:
    """(start, end, kind) of the runs of one tag over the whole text, without white space at their ends and without implausible ones."""
    if not tags.any():
        return []
    edge = np.flatnonzero(np.diff(tags)) + 1
    cut = [0, *edge.tolist(), len(tags)]
    found = []
    for a, b in zip(cut, cut[1:], strict=False):
        if tags[a]:
            inner = text[a:b].strip()
            if inner and plausible(KINDS[tags[a] - 1], inner):
                at = text.index(inner, a)
                found.append((at, at + len(inner), KINDS[tags[a] - 1]))
    return found


def _groups(texts: list[str | None], most: int = 1 << 19) -> Iterator[tuple[int, list[str]]]:
    """(index of the first, texts) with at most `most` characters or one text; nulls are empty."""
    i = 0
    while i < len(texts):
        j, size = i, 0
        while j < len(texts) and (j == i or size + len(texts[j] or "") <= most):
            size += len(texts[j] or "")
            j += 1
        yield i, [t or "" for t in texts[i:j]]
        i = j


def find(docs: DataFrame, net: Net | None = None, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, start, end, kind) of every span, in characters, end exclusive.

    Each text is cut into overlapping windows, all of which the network reads in both directions; windows
    are decoded by the CRF, places in overlaps are taken from the window in which they lie deeper, and runs of
    one tag are joined over the whole text.  Narrow: one pass; the driver trains the network (some kilobytes).

    Null and empty texts have no span; null ids are kept; repeated rows repeat their spans; an empty table
    gives an empty result; a text of any length is read whole, window by window.
    """
    net = net or train()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            at, starts, ends, kinds = [], [], [], []
            for first, texts in _groups(batch.column(1).to_pylist()):
                for k, tags in enumerate(tag_texts(net, texts)):
                    for a, b, kind in spans(tags, texts[k]):
                        at.append(first + k)
                        starts.append(a)
                        ends.append(b)
                        kinds.append(kind)
            yield pa.RecordBatch.from_arrays([batch.column(0).take(pa.array(at, pa.int64())), pa.array(starts, pa.int32()), pa.array(ends, pa.int32()), pa.array(kinds, pa.string())], names=["doc_id", "start", "end", "kind"])

    return slim(docs, id_col, text_col).mapInArrow(run, SCHEMA)


def replace(text: str, found: list[tuple[int, int, str]]) -> str:
    parts, at = [], 0
    for a, b, kind in found:
        parts += [text[at:a], "<", kind, ">"]
        at = b
    return "".join([*parts, text[at:]])


def mask(docs: DataFrame, net: Net | None = None, text_col: str = "text", size_col: str = "n_chars") -> DataFrame:
    """docs with each span replaced by its kind in angle brackets, and size_col, if there is one, brought up to date.

    All rows and columns stay; null and empty texts stay as they are.
    """
    net = net or train()
    column = docs.columns.index(text_col)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts = batch.column(column).to_pylist()
            for first, group in _groups(texts):
                for k, tags in enumerate(tag_texts(net, group)):
                    if found := spans(tags, group[k]):
                        texts[first + k] = replace(group[k], found)
            columns = list(batch.columns)
            columns[column] = pa.array(texts, batch.schema.field(column).type)
            yield pa.RecordBatch.from_arrays(columns, schema=batch.schema)

    out = docs.mapInArrow(run, docs.schema)
    if size_col in docs.columns:
        out = out.withColumn(size_col, F.length(text_col).cast(docs.schema[size_col].dataType))
    return out
