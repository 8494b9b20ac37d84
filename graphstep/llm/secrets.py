"""Secret scans: fixed patterns, and a linear-chain conditional random field.

The field tags every token of a text as the beginning of a secret, inside one,
or outside.  A token is a maximal run of letters, digits and ``_ . / + = -``
in ASCII.  Its features are its shape (length, classes of characters, changes
between them, hexadecimal or not), the two words before it and the one after, as
hashes and by a list of cues, the marks beside it, and features of the whole
text.  Tags are decoded by Viterbi; both ends of a text count as outside.  A span
leaves out a name that an equality sign joins to its first token.

The weights are trained here, by gradient ascent on the log-likelihood, on
texts made from a fixed seed: assignments of credentials, headers, bare keys, and
ordinary prose, numbers, paths and identifiers.

Spans of the patterns stay as they are; one of the field is added unless they
cover it whole.

Viterbi skips nothing that could matter.  Where the score of *outside* leads by
more than twice the range of the transitions, no path that tags otherwise can
win, so texts are decoded in the stretches between such tokens.

Defined cases: a null text counts as empty, with no spans; an empty table gives
an empty result; other columns pass through, and those named like a result give
way; spans are in code points, the end not included.
"""

from __future__ import annotations

import functools
import hashlib
import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import types as T

from . import text as tx

# The patterns of the base scan and the least length of each.
ASSIGN = re.compile(rb"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.IGNORECASE)
ACCESS = re.compile(rb"AKIA[A-Z0-9]+")
LEAST = {"assign": 12, "access": 18, "hex": 16}
KINDS = ("assign", "access", "hex", "crf")

# Words that introduce a credential.
CUES = ("password", "passwd", "secret", "token", "apikey", "api_key", "auth", "bearer", "credential", "private_key", "access_key", "pwd", "key", "client_secret")

_IN_TOKEN = np.zeros(256, bool)
_IN_TOKEN[[*range(48, 58), *range(65, 91), *range(97, 123), *b"_./+=-"]] = True
_HEX = np.zeros(256, bool)
_HEX[[*range(48, 58), *range(97, 103)]] = True
_CLASS = np.zeros(256, np.int8)  # 0 other, 1 digit, 2 small, 3 capital, 4 mark
_CLASS[48:58], _CLASS[97:123], _CLASS[65:91] = 1, 2, 3
_CLASS[list(b"_./+=-")] = 4

B, I, O = 0, 1, 2
_WORDS = 1024  # values of a hashed neighbour; one more stands for none
_SIZES = (8, 5, 5, 5, 8, 3, 4, 5, 4, 3, 3, _WORDS + 1, _WORDS + 1, _WORDS + 1)  # values of each feature
_N_FEATURES = sum(_SIZES)


def _cue_hashes() -> np.ndarray:
    body = b" ".join(c.encode() for c in CUES)
    p = tx.Piece(0, np.frombuffer(body, np.uint8), np.array([0, len(body)])).find_words()
    return np.sort(p.word_hashes())


def features(p: tx.Piece) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Of every token: start, end, row, and the indices of its active features."""
    data, n = p.data, len(p.data)
    if not n:
        z = np.zeros(0, np.int64)
        return z, z, z, np.zeros((0, len(_SIZES)), np.int32)
    solid = _IN_TOKEN[data]
    edge = np.zeros(n + 1, bool)
    edge[p.offsets] = True
    first, last = solid.copy(), solid.copy()
    first[1:] &= ~solid[:-1] | edge[1:-1]
    last[:-1] &= ~solid[1:] | edge[1:-1]
    start, end = np.flatnonzero(first), np.flatnonzero(last) + 1
    if not len(start):
        z = np.zeros(0, np.int64)
        return z, z, z, np.zeros((0, len(_SIZES)), np.int32)
    row = np.searchsorted(p.offsets[1:], start, side="right")

    def within(marks: np.ndarray) -> np.ndarray:
        total = np.zeros(n + 1, np.int32)
        np.cumsum(marks, out=total[1:])
        return total[end] - total[start]

    kind = _CLASS[data]
    size = (end - start).astype(np.int64)
    digits, small, capitals, marks = (within(kind == k) for k in (1, 2, 3, 4))
    change = np.zeros(n, bool)
    change[1:] = (kind[1:] != kind[:-1]) & solid[1:] & solid[:-1]
    changes = within(change)
    is_hex = within(_HEX[data]) == size
    hashes = tx.span_hashes(tx.LOWER[data], start, end)
    cues = np.isin(hashes, _cue_hashes())
    words = (hashes & np.uint64(_WORDS - 1)).astype(np.int32)

    def before(x: np.ndarray, k: int, fill) -> np.ndarray:
        out = np.full(len(x), fill, x.dtype)
        out[k:] = x[:-k]
        out[k:][row[k:] != row[:-k]] = fill
        return out

    def after(x: np.ndarray, fill) -> np.ndarray:
        out = np.full(len(x), fill, x.dtype)
        out[:-1] = x[1:]
        out[:-1][row[:-1] != row[1:]] = fill
        return out

    cue1, cue2 = before(cues, 1, False), before(cues, 2, False)
    alone = before((size == 1) & (data[start] == 61), 1, False)  # a mark of equality on its own
    left = np.where(start > p.offsets[row], data[np.maximum(start - 1, 0)], 32)
    right = np.where(end < p.offsets[row + 1], data[np.minimum(end, n - 1)], 32)
    quote = lambda x: (x == 34) | (x == 39) | (x == 96)
    share = lambda x, cuts: np.searchsorted(cuts, x / size, side="right")
    per_row = np.bincount(row, minlength=p.rows)
    noted = np.bincount(row, weights=(digits > 0) & (small + capitals > 0) & (size >= 12), minlength=p.rows)
    signs = np.bincount(np.searchsorted(p.offsets[1:], np.flatnonzero((data == 61) | (data == 123) | (data == 59)), side="right"), minlength=p.rows)
    columns = [
        np.searchsorted([4, 8, 12, 16, 24, 36, 64], size, side="right"),
        share(digits, [0.01, 0.15, 0.35, 0.99]),
        share(small, [0.01, 0.3, 0.7, 0.99]),
        share(capitals, [0.01, 0.15, 0.5, 0.99]),
        np.minimum(changes, 7),
        np.where(is_hex, np.where(digits > 0, 2, 1), 0),
        cue1 * 2 + (cue2 & alone) * 1,
        np.where(quote(left), 1, np.where((left == 61) | (left == 58), 2, np.where(left == 32, 0, np.where(left == 10, 3, 4)))),
        np.where(quote(right), 1, np.where(right == 32, 0, np.where((right == 44) | (right == 59), 2, 3))),
        np.searchsorted([0.0005, 0.05], (noted / np.maximum(per_row, 1))[row], side="right"),
        np.searchsorted([0.002, 0.02], (signs / np.maximum(np.diff(p.offsets), 1))[row], side="right"),
        before(words, 1, _WORDS),
        before(words, 2, _WORDS),
        after(words, _WORDS),
    ]
    base = np.cumsum([0, *_SIZES[:-1]])
    return start, end, row, np.stack([np.asarray(c, np.int32) + b for c, b in zip(columns, base)], axis=1)


# ---- training -------------------------------------------------------------


# Words of the made texts.
_PROSE = """the of and to in is was for that with on as by at from this are be it an or have not they you we his her which one all
were their there been has when who more no if out so what up said its about than into them can only other new some could time these two may then do
first any my now such like our over man me even most made after also did many before must through back years where much your way well down should
because each just those people how too little state good very make world still own see men work long get here between both life being under never day
same another know while last might us great old year off come since against go came right used take three""".split()
_TECHNICAL = """server client config file deploy build release version service cluster node docker image registry branch commit merge request response
header cookie session user login admin database host port endpoint region bucket webhook channel pipeline runner job test stage production local debug
export import return value name id type path url size count index table column row update delete insert select hash digest checksum sha md5 uuid""".split()
_HEADS = """Authorization: Bearer|Authorization: Basic|Authorization: token|X-Api-Key:|X-Auth-Token:|Bearer|Private-Token:|credentials:|signing key|access key|secret key
api key|api key is|key is|token is|the token|password is|the password|my password|login with|passphrase""".replace("\n", "|").split("|")
_PREFIXES = "ghp_ gho_ sk- sk_live_ rk_live_ pk_test_ xoxb- xoxp- glpat- npm_ hf_ SG. AIza ya29. eyJ dop_v1_ shpat_ key- whsec_".split()


def _made_lines(seed: int, n: int) -> list[tuple[str, list[tuple[int, int]]]]:
    """Texts with the spans of their secrets."""
    rng = np.random.default_rng(seed)
    pick = lambda chars, lo, hi: "".join(rng.choice(list(chars), int(rng.integers(lo, hi))))
    one = lambda options: options[int(rng.integers(len(options)))]
    digits, small = "0123456789", "abcdefghijklmnopqrstuvwxyz"
    mixed = digits + small + small.upper()

    def word() -> str:
        w = one(_PROSE) if rng.random() < 0.6 else one(_TECHNICAL) if rng.random() < 0.6 else pick(small, 2, 14)
        kind = rng.random()
        return w.capitalize() if kind < 0.1 else w.upper() if kind < 0.15 else w + "." if kind < 0.25 else w + "," if kind < 0.3 else w

    def plain() -> str:
        kind = int(rng.integers(0, 16))
        if kind == 0:
            return pick(digits, 1, 17)
        if kind == 1:
            return "/" + "/".join(pick(small, 2, 9) for _ in range(3)) + ".py"
        if kind == 2:
            return ".".join(pick(digits, 1, 4) for _ in range(4))
        if kind == 3:
            return "_".join(one(_TECHNICAL) for _ in range(int(rng.integers(2, 5))))
        if kind == 4:
            return f"{one(_TECHNICAL)} = {word()}"
        if kind == 5:
            return f"{pick(small, 2, 9)}.{pick(digits, 1, 3)}@{pick(small, 3, 8)}.example.com"
        if kind == 6:
            return f"https://www.{pick(small, 4, 12)}.com/{pick(small, 3, 9)}/{one(_TECHNICAL)}-{word()}?page={pick(digits, 1, 3)}"
        if kind == 7:
            return f"{one(CUES)} {word()}"
        if kind == 8:
            return f"{pick(digits, 4, 5)}-{pick(digits, 2, 3)}-{pick(digits, 2, 3)}T{pick(digits, 2, 3)}"
        if kind == 9:
            return word() + "-" + word() + "-" + word()
        if kind == 10:
            return f"{one(_HEADS)} {word()}"
        if kind == 11:
            return one(_TECHNICAL) + "".join(w.capitalize() for w in (one(_TECHNICAL), one(_PROSE), one(_TECHNICAL)))
        if kind == 12:
            return f"{one(_TECHNICAL)}-{pick(digits, 1, 4)}.{pick(digits, 1, 3)}.{pick(digits, 1, 3)}-{one(_TECHNICAL)}"
        if kind == 13:
            return f"v{pick(digits, 1, 3)}.{pick(digits, 1, 3)}" + word()
        return pick(small, 14, 30) if kind == 14 else word() + "="

    def secret() -> str:
        kind = int(rng.integers(0, 6))
        if kind == 0:
            return pick("0123456789abcdef", 20, 65)
        if kind == 1:
            return pick(digits + small.upper(), 16, 40)
        if kind == 2:
            return one(_PREFIXES) + pick(mixed, 16, 44)
        if kind == 3:
            return "eyJ" + pick(mixed, 14, 30) + "." + pick(mixed + "_-", 24, 60) + "." + pick(mixed + "_-", 20, 44)
        return pick(mixed, 16, 44) if kind == 4 else pick(mixed + "+/", 24, 60) + "=" * int(rng.integers(0, 3))

    out = []
    for _ in range(n):
        parts, spans, at = [], [], 0
        for _ in range(int(rng.integers(6, 26))):
            mark = rng.random()
            if mark < 0.05:
                quote = one(['"', "'", "", ""])
                lead = f"{one(CUES)}{one([' = ', '=', ': ', ':', '='])}{quote}"
                s = secret() if rng.random() < 0.85 else pick(mixed, 12, 20) + one(digits)
                piece = lead + s + quote
                spans.append((at + len(lead), at + len(lead) + len(s)))
            elif mark < 0.08:
                lead, s = one(_HEADS) + " ", secret()
                piece = lead + s
                spans.append((at + len(lead), at + len(piece)))
            elif mark < 0.10:
                piece = secret()
                spans.append((at, at + len(piece)))
            else:
                piece = word() if mark < 0.8 else plain()
            parts += [piece, one([" ", " ", " ", " ", "\n"])]
            at += len(piece) + 1
        out.append(("".join(parts), spans))
    return out


def _scores(weights: np.ndarray, feats: np.ndarray) -> np.ndarray:
    out = np.zeros((len(feats), 3), np.float32)
    for k in range(feats.shape[1]):
        out += weights[feats[:, k]]
    return out


def _viterbi(scores: np.ndarray, moves: np.ndarray, leave: np.ndarray) -> np.ndarray:
    """Best tags of one stretch that starts and ends beside outside tokens."""
    best, back = scores[0] + moves[O], []
    for row in scores[1:]:
        through = best[:, None] + moves
        back.append(through.argmax(axis=0))
        best = through.max(axis=0) + row
    tag = int((best + leave).argmax())
    tags = [tag]
    for b in reversed(back):
        tag = int(b[tag])
        tags.append(tag)
    return np.array(tags[::-1])


@functools.lru_cache(maxsize=4)
def trained(seed: int = 17, lines: int = 1200, rounds: int = 80, rate: float = 0.5) -> tuple[np.ndarray, np.ndarray]:
    """Weights (feature, tag) and transitions, by full-batch ascent on the log-likelihood."""
    made = _made_lines(seed, lines)
    raw = [t.encode() for t, _ in made]
    p = tx.Piece(0, np.frombuffer(b"".join(raw), np.uint8), np.concatenate([[0], np.cumsum([len(r) for r in raw])]))
    start, end, row, feats = features(p)
    gold = np.full(len(start), O)
    for r, (_, spans) in enumerate(made):
        for a, b in spans:
            at = np.flatnonzero((row == r) & (start < p.offsets[r] + b) & (end > p.offsets[r] + a))
            gold[at[:1]], gold[at[1:]] = B, I
    # Sequences padded to one length, so that forward and backward run over all at once.
    size = np.bincount(row, minlength=len(made))
    longest = int(size.max())
    place = np.arange(len(row)) - (np.cumsum(size) - size)[row]
    live = np.zeros((len(made), longest), bool)
    live[row, place] = True
    y = np.full((len(made), longest), O)
    y[row, place] = gold
    weights, moves = np.zeros((_N_FEATURES, 3)), np.zeros((3, 3))
    gold_w = np.zeros_like(weights)
    for k in range(feats.shape[1]):
        np.add.at(gold_w, (feats[:, k], gold), 1)
    gold_m = np.zeros((3, 3))
    pairs = live[:, 1:]
    np.add.at(gold_m, (y[:, :-1][pairs], y[:, 1:][pairs]), 1)
    some = size > 0  # both ends of a text count as outside
    ends = y[np.arange(len(made)), np.maximum(size - 1, 0)]
    np.add.at(gold_m, (np.full(some.sum(), O), y[some, 0]), 1)
    np.add.at(gold_m, (ends[some], np.full(some.sum(), O)), 1)
    step_w, step_m = np.zeros_like(weights), np.zeros_like(moves)
    for _ in range(rounds):
        emit = np.zeros((len(made), longest, 3))
        emit[row, place] = _scores(weights, feats)
        alpha, beta = np.zeros_like(emit), np.zeros_like(emit)
        alpha[:, 0] = emit[:, 0] + moves[O]
        beta[:, longest - 1] = moves[:, O]
        for t in range(1, longest):
            x = alpha[:, t - 1, :, None] + moves
            top = x.max(axis=1)
            new = top + np.log(np.exp(x - top[:, None]).sum(axis=1)) + emit[:, t]
            alpha[:, t] = np.where(live[:, t, None], new, alpha[:, t - 1])
        for t in range(longest - 2, -1, -1):
            x = moves + (emit[:, t + 1] + beta[:, t + 1])[:, None, :]
            top = x.max(axis=2)
            new = top + np.log(np.exp(x - top[:, :, None]).sum(axis=2))
            beta[:, t] = np.where(live[:, t + 1, None], new, moves[:, O])
        z = alpha[:, -1] + moves[:, O]
        total = z.max(axis=1) + np.log(np.exp(z - z.max(axis=1, keepdims=True)).sum(axis=1))
        prob = np.exp(alpha + beta - total[:, None, None])[row, place]
        hope_w = np.stack([np.bincount(feats.ravel(), weights=np.repeat(prob[:, y_], feats.shape[1]), minlength=_N_FEATURES) for y_ in range(3)], axis=1)
        joint = alpha[:, :-1, :, None] + moves + (emit + beta)[:, 1:, None, :] - total[:, None, None, None]
        hope_m = np.exp(joint[pairs]).sum(axis=0)
        hope_m[O] += np.exp(alpha[some, 0] + beta[some, 0] - total[some, None]).sum(axis=0)
        hope_m[:, O] += np.exp(z[some] - total[some, None]).sum(axis=0)
        grad_w, grad_m = (gold_w - hope_w) - 0.5 * weights, (gold_m - hope_m) - 0.5 * moves
        step_w += grad_w**2
        step_m += grad_m**2
        weights += rate * grad_w / np.sqrt(step_w + 1e-8)
        moves += rate * grad_m / np.sqrt(step_m + 1e-8)
    return weights.astype(np.float32), moves.astype(np.float32)


def tag(p: tx.Piece, model: tuple[np.ndarray, np.ndarray]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(row, start, end) in bytes of every secret that the field finds in a piece."""
    start, end, row, feats = features(p)
    weights, moves = model
    scores = _scores(weights, feats)
    lead = scores[:, O] - np.maximum(scores[:, B], scores[:, I])
    unsure = np.flatnonzero(lead <= 2 * float(moves.max() - moves.min()))
    if not len(unsure):
        z = np.zeros(0, np.int64)
        return z, z, z
    cut = np.flatnonzero((np.diff(unsure) > 1) | (np.diff(row[unsure]) > 0)) + 1
    tags = np.full(len(start), O)
    lone = []
    for stretch in np.split(unsure, cut):
        if len(stretch) == 1:
            lone.append(stretch[0])
        else:
            tags[stretch] = _viterbi(scores[stretch], moves, moves[:, O])
    if lone:
        at = np.array(lone)
        tags[at] = (scores[at] + moves[O] + moves[:, O]).argmax(axis=1)
    inside = tags != O
    begins = inside.copy()
    begins[1:] &= (tags[1:] == B) | ~inside[:-1] | (row[1:] != row[:-1])
    ends = inside.copy()
    ends[:-1] &= ~inside[1:] | begins[1:]
    b, e = np.flatnonzero(begins), np.flatnonzero(ends)
    first = start[b].copy()
    for k, (x, y) in enumerate(zip(start[b], end[b])):
        _, sign, value = p.data[x:y].tobytes().rstrip(b"=").rpartition(b"=")
        if sign and value:
            first[k] = x + len(p.data[x:y].tobytes().rstrip(b"=")) - len(value)
    return row[b], first, end[e]


# ---- scanning -------------------------------------------------------------


def _hex_runs(p: tx.Piece) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    on = np.zeros(len(p.data) + 2, np.int8)
    on[1:-1] = _HEX[p.data]
    turn = np.diff(on)
    start, end = np.flatnonzero(turn == 1), np.flatnonzero(turn == -1)
    # A run across the seam of two texts is one of each.
    row, row_end = np.searchsorted(p.offsets[1:], start, side="right"), np.searchsorted(p.offsets[1:], end - 1, side="right")
    across = row != row_end
    if across.any():
        seams = np.unique(p.offsets[1:-1])
        extra = seams[(on[seams] == 1) & (on[seams + 1] == 1)]
        start, end = np.sort(np.concatenate([start, extra])), np.sort(np.concatenate([end, extra]))
        row = np.searchsorted(p.offsets[1:], start, side="right")
    long = end - start >= LEAST["hex"]
    return row[long], start[long], end[long]


def _covered(a: int, b: int, spans: list[tuple[int, int]]) -> bool:
    """Whether the spans together take in all from a to b."""
    for x, y in sorted(spans):
        if x > a:
            return False
        a = max(a, y)
        if a >= b:
            return True
    return False


def scan(p: tx.Piece, model: tuple[np.ndarray, np.ndarray]) -> list[list[tuple[int, str, int]]]:
    """Of each text, its spans as (start, kind, end) in code points, by start and then kind."""
    found: list[list[tuple[int, int, int]]] = [[] for _ in range(p.rows)]  # bytes within the text
    for r, a, b in zip(*_hex_runs(p)):
        found[r].append((a - p.offsets[r], 2, b - p.offsets[r]))
    for r in range(p.rows):
        raw = p.data[p.offsets[r] : p.offsets[r + 1]].tobytes()
        found[r] += [(m.start(), 0, m.end()) for m in ASSIGN.finditer(raw) if m.end(2) - m.start(2) >= LEAST["assign"]]
        if b"AKIA" in raw:
            found[r] += [(m.start(), 1, m.end()) for m in ACCESS.finditer(raw) if m.end() - m.start() >= LEAST["access"]]
    for r, a, b in zip(*tag(p, model)):
        a, b = a - p.offsets[r], b - p.offsets[r]
        if not _covered(a, b, [(x, y) for x, k, y in found[r] if k < 3]):
            found[r].append((a, 3, b))
    out = []
    for r, spans in enumerate(found):
        if spans:
            lead = (p.data[p.offsets[r] : p.offsets[r + 1]] & 0xC0) != 0x80
            at = np.zeros(len(lead) + 1, np.int64)
            np.cumsum(lead, out=at[1:])
            out.append([(int(at[a]), KINDS[k], int(at[b])) for a, k, b in sorted(spans)])
        else:
            out.append([])
    return out


def _listed(spans: list[tuple[int, str, int]]) -> str:
    return ",".join(f"{k}:{a}:{b}" for a, k, b in spans)


def find_secrets(docs: DataFrame, text: str = "text", redact: str | None = None) -> DataFrame:
    """All columns, with ``n_assign``, ``n_access``, ``n_hex``, ``base_sha256`` and ``spans``.

    With ``redact``, each stretch that spans cover is replaced by that string in the text.
    """
    new = {"n_assign": T.LongType(), "n_access": T.LongType(), "n_hex": T.LongType(), "base_sha256": T.StringType(), "spans": T.StringType()}
    kept = [f for f in docs.schema.fields if f.name not in new]
    schema = T.StructType([*(f for f in kept if redact is None or f.name != text), *(T.StructField(k, v) for k, v in new.items()), *([T.StructField(text, T.StringType())] if redact is not None else [])])
    model = docs.sparkSession.sparkContext.broadcast(trained())  # a few hundred weights

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for p in tx.pieces(batch.column(text), words=False):
                some, rows, texts = batch.slice(p.first, p.rows), [], []
                known = some.column(text).is_valid().to_pylist()
                for r, spans in enumerate(scan(p, model.value)):
                    base = [s for s in spans if s[1] != "crf"]
                    kinds = [s[1] for s in base]
                    rows.append((kinds.count("assign"), kinds.count("access"), kinds.count("hex"), hashlib.sha256(_listed(base).encode()).hexdigest(), _listed(spans)))
                    if redact is not None:
                        texts.append(_redacted(p.text(r), spans, redact) if known[r] else None)
                columns = {k: pa.array([x[c] for x in rows], pa.int64() if c < 3 else pa.string()) for c, k in enumerate(new)}
                if redact is not None:
                    columns[text] = pa.array(texts, pa.string())
                yield tx.with_columns(some, **columns)

    return docs.select(*(f.name for f in kept)).mapInArrow(run, schema)


def _redacted(text: str, spans: list[tuple[int, str, int]], by: str) -> str:
    out, at = [], 0
    for a, _, b in spans:
        if a >= at:
            out += [text[at:a], by]
        at = max(at, b)
    return "".join([*out, text[at:]]) if out else text
