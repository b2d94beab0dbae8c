"""A linear-chain conditional random field over word-shape features, in numpy.

Words are runs of anything but space and 0x09-0x0D; a sequence is one line. Each word has a few
small categorical features of its own and of its neighbours; a label's score is the sum of one
weight per feature value plus transition weights. Training maximises the penalised likelihood of
a small labelled table by forward-backward; decoding is Viterbi over padded batches of lines.
"""

from __future__ import annotations

import re
from dataclasses import dataclass

import numpy as np

#: Kinds the field labels, and words that announce them.
KINDS = ("secret", "ident", "mailname")
CUES = (
    "token", "secret", "password", "passwd", "apikey", "api_key", "key", "bearer",
    "ssn", "iban", "passport", "account", "tel", "phone", "call", "fax",
    "at", "dot", "[at]", "(at)", "[dot]", "(dot)", "=", ":",
)
#: Character classes as bits.
LOWER, UPPER, DIGIT, HEX, JOINT, AT, OTHER, QUOTE = (1 << i for i in range(8))

LABELS = ("O", *(f"{p}-{k}" for k in KINDS for p in "BI"))
N_CUES = len(CUES) + 1
#: Value counts of the features: classes present, length, digits, cue; left and right cue and
#: digits; cues two words off; and whether the word is plain: no digit, and no cue that near.
FEATURES = (256, 10, 8, N_CUES, N_CUES * 8, N_CUES * 8, N_CUES, N_CUES, 2)

_CLASS = np.full(128, OTHER, np.uint8)
for _chars, _bits in (("abcdef", LOWER | HEX), ("ghijklmnopqrstuvwxyz", LOWER), ("ABCDEF", UPPER | HEX), ("GHIJKLMNOPQRSTUVWXYZ", UPPER), ("0123456789", DIGIT | HEX), ("-./", JOINT), ("@", AT), ("\"'`,;()[]{}", QUOTE)):
    for _c in _chars:
        _CLASS[ord(_c)] = _bits
_HEXLESS = LOWER | UPPER


def words_of(codes: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Starts and ends of the words in an array of code points, and each word's line number."""
    blank = (codes == 32) | ((codes >= 9) & (codes <= 13))
    edge = np.diff(np.r_[True, blank, True].astype(np.int8))
    starts, ends = np.flatnonzero(edge == -1), np.flatnonzero(edge == 1)
    line = np.cumsum(codes == 10)
    return starts, ends, (line[starts] if len(starts) else np.zeros(0, np.int64))


def _cue_ids(codes: np.ndarray, starts: np.ndarray, ends: np.ndarray, present: np.ndarray) -> np.ndarray:
    """Index of the cue a word is, after dropping closing punctuation; 0 for none.

    Only short words without digits are spelled out, so the cost is in the candidates alone."""
    out = np.zeros(len(starts), np.int16)
    size = ends - starts
    longest = max(map(len, CUES)) + 1
    first = np.where(codes[starts] < 128, codes[starts] | 32, 0)
    heads = np.unique([ord(c[0]) | 32 for c in CUES])
    for i in np.flatnonzero((size <= longest) & np.isin(first, heads) & ((present & DIGIT) == 0)).tolist():
        word = codes[starts[i] : ends[i]].astype("<u4").tobytes().decode("utf-32-le").lower()
        at = _CUE_AT.get(word) or _CUE_AT.get(word.rstrip(":=,.")) or 0
        out[i] = at
    return out


_CUE_AT = {c: i + 1 for i, c in enumerate(CUES)}
_ATS = [_CUE_AT[c] for c in ("at", "[at]", "(at)")]
_DOTS = [_CUE_AT[c] for c in ("dot", "[dot]", "(dot)")]
_GATE = re.compile(r"[0-9]|[\x20\x09-\x0D](?:" + "|".join(re.escape(c) for c in CUES if CUES.index(c) + 1 not in _ATS) + r")[:=,.]*(?=[\x20\x09-\x0D]|\Z)")


def gate(text: str) -> bool:
    """Whether a text may have a word that is not plain: a digit, or a cue ("at" needs a "dot")."""
    return _GATE.search("\n" + text.lower()) is not None


def features(codes: np.ndarray, starts: np.ndarray, ends: np.ndarray, line: np.ndarray) -> np.ndarray:
    """Feature values, one row per word and one column per entry of FEATURES."""
    n = len(starts)
    if not n:
        return np.zeros((0, len(FEATURES)), np.int32)
    small = _CLASS[np.minimum(codes, 127)]
    small = np.where(codes < 128, small, LOWER).astype(np.uint8)
    size = ends - starts
    bounds = np.c_[starts, ends].ravel()
    if bounds[-1] == len(codes):
        bounds, small = bounds, np.r_[small, np.uint8(0)]
    present = np.bitwise_or.reduceat(small, bounds)[::2]
    plain_letters = ((small & _HEXLESS) > 0) & ((small & HEX) == 0)
    only_hex = np.add.reduceat(plain_letters.view(np.uint8), bounds, dtype=np.int32)[::2] == 0
    digits = np.add.reduceat(((small & DIGIT) > 0).view(np.uint8), bounds, dtype=np.int32)[::2]
    shape = (present & ~np.uint8(HEX)) | (only_hex & ((present & DIGIT) > 0)).astype(np.uint8) * np.uint8(HEX)
    length = np.searchsorted([2, 3, 4, 6, 9, 13, 20, 32, 64], size, side="right")
    digit = np.minimum(np.searchsorted([1, 2, 3, 4, 5, 8, 13], digits, side="right"), 7)
    cue = _cue_ids(codes, starts, ends, present)
    dotted = np.unique(line[np.isin(cue, _DOTS)])
    cue[np.isin(cue, _ATS) & ~np.isin(line, dotted)] = 0
    same = np.r_[False, line[1:] == line[:-1]]
    left = np.where(same, np.r_[0, (cue[:-1] * 8 + digit[:-1]) + 0], 0)
    right = np.where(np.r_[same[1:], False], np.r_[cue[1:] * 8 + digit[1:], 0], 0)
    same2 = np.r_[False, False, same[2:] & same[1:-1]] if n > 1 else np.zeros(n, bool)
    left2 = np.where(same2, np.r_[0, 0, cue[:-2]][:n], 0)
    right2 = np.where(np.r_[same2[2:], False, False][:n], np.r_[cue[2:], 0, 0][:n], 0)
    plain = (digit == 0) & (cue == 0) & (left == 0) & (right == 0) & (left2 == 0) & (right2 == 0)
    return np.stack([shape, length, digit, cue, left, right, left2, right2, plain], axis=1).astype(np.int32)


@dataclass
class Field:
    """Weights: one table (values, labels) per feature, transitions, and starting scores."""

    tables: list[np.ndarray]
    moves: np.ndarray
    start: np.ndarray

    def scores(self, values: np.ndarray) -> np.ndarray:
        out = np.zeros((len(values), len(LABELS)))
        for table, column in zip(self.tables, values.T):
            out += table[column]
        return out

    def plain_is_outside(self) -> bool:
        """Whether O wins every line of plain words (no digit, no cue near), by the trained weights.

        ``cost`` is the least by which O leads a label over all shapes and lengths such a word can
        have. With every word that bad, the best path that leaves O is followed until it gains no
        more; if it stays below the path of O alone, no line of any length can leave O.
        """
        shapes = [x for x in range(256) if not x & DIGIT]
        lead = self.tables[0][shapes][:, None, :] + self.tables[1][None, :, :] + self.tables[-1][1]
        for table in self.tables[2:-1]:
            lead = lead + table[0]
        cost = (lead[..., :1] - lead).reshape(-1, len(LABELS)).min(axis=0)
        step = self.moves - self.moves[0, 0] - cost
        left = self.start - self.start[0] - cost
        left[0] = -np.inf
        for _ in range(3 * len(LABELS)):
            after = (left[:, None] + step).max(axis=0)
            after[1:] = np.maximum(after[1:], step[0, 1:])
            left = np.maximum(left, after)
            if left.max() >= 0:
                return False
        return bool((left >= (left[:, None] + step).max(axis=0)).all())

    def decode(self, values: np.ndarray, line: np.ndarray, cells: int = 400_000) -> np.ndarray:
        """Best labels by Viterbi, line by line, in padded batches of lines of like length."""
        labels = np.zeros(len(values), np.int8)
        if not len(values):
            return labels
        first = np.flatnonzero(np.r_[True, line[1:] != line[:-1]])
        size = np.diff(np.r_[first, len(values)])
        order = np.argsort(size, kind="stable")
        at = 0
        while at < len(order):
            till = at + 1
            while till < len(order) and size[order[till]] * (till + 1 - at) <= cells:
                till += 1
            self._viterbi(values, first[order[at:till]], size[order[at:till]], labels)
            at = till
        return labels

    def _viterbi(self, values, first, size, labels) -> None:
        longest, n = int(size.max()), len(first)
        rows = np.minimum(first[:, None] + np.arange(longest), (first + size - 1)[:, None])
        emit = self.scores(values[rows.ravel()]).reshape(n, longest, -1)
        back = np.zeros((longest, n, len(LABELS)), np.int8)
        best = self.start + emit[:, 0]
        for t in range(1, longest):
            step = best[:, :, None] + self.moves
            back[t] = step.argmax(axis=1)
            new = step.max(axis=1) + emit[:, t]
            live = (t < size)[:, None]
            best = np.where(live, new, best)
        now = best.argmax(axis=1)
        for t in range(longest - 1, -1, -1):
            here = t < size
            labels[first[here] + t] = now[here]
            if t:
                now = np.where(here, back[t, np.arange(n), now], now)


#: Score of a label that may not start, or follow another.
BARRED = -1e4


def _smoothed_logsum(x: np.ndarray, axis: int) -> np.ndarray:
    top = x.max(axis=axis, keepdims=True)
    return (top + np.log(np.exp(x - top).sum(axis=axis, keepdims=True))).squeeze(axis)


def train(rows: list[tuple[str, list[tuple[str, int, int]]]], rounds: int = 150, rate: float = 0.3, penalty: float = 0.02) -> Field:
    """Fit a field on (text, spans of kind, start, end) by Adagrad ascent of the likelihood."""
    examples = []
    for text, spans in rows:
        codes = np.frombuffer(text.encode("utf-32-le"), "<u4")
        starts, ends, line = words_of(codes)
        gold = np.zeros(len(starts), np.int64)
        for kind, s, e in spans:
            inside = np.flatnonzero((starts < e) & (ends > s))
            gold[inside] = LABELS.index(f"I-{kind}")
            gold[inside[:1]] = LABELS.index(f"B-{kind}")
        examples.append((features(codes, starts, ends, line), gold))
    k = len(LABELS)
    field = Field([np.zeros((n, k)) for n in FEATURES], np.zeros((k, k)), np.zeros(k))
    for to, label in enumerate(LABELS):
        if label[0] == "I":  # follows its own kind only
            field.start[to] = BARRED
            field.moves[[i for i, x in enumerate(LABELS) if x[1:] != label[1:]], to] = BARRED
    barred = [p == BARRED for p in (*field.tables, field.moves, field.start)]
    parts = [*field.tables, field.moves, field.start]
    power = [np.full_like(p, 1e-6) for p in parts]
    for _ in range(rounds):
        grads = [np.zeros_like(p) for p in parts]
        for values, gold in examples:
            emit, n = field.scores(values), len(gold)
            alpha, beta = np.zeros((n, k)), np.zeros((n, k))
            alpha[0] = field.start + emit[0]
            for t in range(1, n):
                alpha[t] = _smoothed_logsum(alpha[t - 1][:, None] + field.moves, 0) + emit[t]
            for t in range(n - 2, -1, -1):
                beta[t] = _smoothed_logsum(field.moves + (emit[t + 1] + beta[t + 1])[None, :], 1)
            total = _smoothed_logsum(alpha[-1], 0)
            node = np.eye(k)[gold] - np.exp(alpha + beta - total)
            for grad, column in zip(grads, values.T):
                np.add.at(grad, column, node)
            grads[-1] += node[0]
            for t in range(1, n):
                pair = np.exp(alpha[t - 1][:, None] + field.moves + (emit[t] + beta[t])[None, :] - total)
                grads[-2] -= pair
                grads[-2][gold[t - 1], gold[t]] += 1
        for part, grad, p, never in zip(parts, grads, power, barred):
            grad -= penalty * part
            grad[never] = 0
            p += grad * grad
            part += rate * grad / np.sqrt(p)
    return field


_MARK = re.compile(r"\{(\w+)\|([^}]*)\}")


def marked(line: str) -> tuple[str, list[tuple[str, int, int]]]:
    """A text and its spans, from a line that writes each span as {kind|words}."""
    text, spans, at = "", [], 0
    for m in _MARK.finditer(line):
        text += line[at : m.start()]
        spans.append((m[1], len(text), len(text) + len(m[2])))
        text += m[2]
        at = m.end()
    return text + line[at:], spans


#: The small labelled table that is used where none is given.
LABELLED = (
    'the token = "{secret|9f86d081884c7d659a2feaa0c55ad015a3bf4f1b}" was left here',
    'token = "{secret|04dbebab91ab85687d33eeaaf9ac699e1188f962}" with more words',
    "set api_key = {secret|A81kd93Jf02mmQ7x9ZpL44} and go on",
    "password: {secret|hunter22secure9} is what they used",
    "my password: {secret|S3curePass99} and my name",
    "Authorization: Bearer {secret|eyJhbGciOiJIUzI1NiJ9abc123def456}",
    'words and then token = "{secret|2abc3ff2ca8fb1e4c565a0eb63815530a948bdde}"',
    "secret = {secret|7c4a8d09ca3762af61e59520943dc26494f8941b} stays hidden",
    "the sum 9f86d081884c7d659a2feaa0c55ad015a3bf4f1b of the file",
    "her ssn {ident|078-05-1120} is on file",
    "ssn: {ident|219-09-9999} and more",
    "passport {ident|C01X00T47} was lost in town",
    "iban {ident|DE89 3704 0044 0532 0130 00} for the rent",
    "pay to iban {ident|GB29 NWBK 6016 1331 9268 19} today",
    "account {ident|12345678} at the bank",
    "call {ident|555-867-5309} after six",
    "tel: {ident|030-123-4567} or write",
    "phone {ident|212-555-0147} at any time",
    "fax {ident|040-7654-321} if you must",
    "write to {mailname|jane dot doe at example dot com} for news",
    "reach {mailname|bob [at] example [dot] org} any day",
    "or {mailname|ann (at) example (dot) net} instead",
    "mail me {mailname|sales at example dot com} please",
    "we met at the corner and he sat at home",
    "look at the dot on the map at noon",
    "the key to the door is here at last",
    "call me when the token of thanks is ready",
    "a key idea : the secret of the house",
    "the account of that day was long",
    "in 1998 there were 1200 people and 35 dogs",
    "chapter 12 page 304 of the book",
    "it costs 19.99 or 25.50 with tax",
    "version 2.4.1 was out on 2021-03-04 at 12:30",
    "the year 2020 and the year 2021",
    "Thtion | edeaing | onrein | ndwhst | thouinor",
    "Ofthstrent### thoner$$$ to%%% ththwh$$$ oueand$$$",
    "THERTI!! THEAHEBLE!! TISTWH!! ENREON!! WAS!! LY!!",
    "Das ist ein Haus und die Katze ist alt.",
    "La maison est grande et le chat est petit.",
    "El perro es grande, y la casa es azul.",
    "It's the well-known end-to-end test (of course), isn't it?",
    "He said \"no\" and left; she stayed.",
    "mail jane.doe@example.com or visit 10.0.0.1 now",
    "card 4417123456789113 and phone +1 (212) 555-0100 on file",
    "plain words with nothing to hide",
    "one",
    "The and of to, in. And a the",
    "call him. tel is down. phone is off. fax is old",
    "the password of the day is a word",
    "iban and ssn and passport are terms",
    "his ssn is {ident|406-81-2239} he said",
    "the passport is {ident|K47T20991} they wrote",
    "(so) the [old] and (new) way, [sic] (and) \"both\" (well) `then` (or) [not] (yet)",
    "(see) the (long) [list] of (names), {like} (these) (here) and 'there'",
    "[a] (b) [c] (d) and (then) [so] on (and) on",
    "w1 w2 w33 w404 w5120 w1001 w9123 w4040 w61077 w712345 x8 y99 then w10 w11",
    "item12 of part7 in room101 and gate4 with b2b and mp3",
)


def labelled_rows() -> list[tuple[str, list[tuple[str, int, int]]]]:
    return [marked(x) for x in LABELLED]
