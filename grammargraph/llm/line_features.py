"""Features of every line of a text, computed for whole batches by array operations over the bytes."""

from __future__ import annotations

import re
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np

#: What a line is described by, each cut into bins at the edges given; the last two compare it with its document.
EDGES: dict[str, tuple[float, ...]] = {
    "log_words": (0.5, 1.5, 2.5, 3.5, 5.5),
    "word_length": (1.5, 3.0, 4.0, 5.0, 6.0, 7.5, 10.0),
    "upper_share": (0.01, 0.05, 0.2, 0.5),
    "digit_share": (0.001, 0.02, 0.1, 0.3),
    "symbol_share": (0.001, 0.02, 0.06, 0.15, 0.3),
    "pipe_share": (0.001, 0.01, 0.05),
    "shout_share": (0.001, 0.01, 0.05),
    "stop_share": (0.02, 0.08, 0.15, 0.25, 0.4, 0.6),
    "other_script_share": (0.01, 0.1, 0.3),
    "distinct_share": (0.05, 0.2, 0.4, 0.6, 0.8, 0.95),
    "sentence_end": (0.5,),
    "seen_before": (0.5,),
    "document_distinct_share": (0.02, 0.1, 0.3, 0.5, 0.8),
}
WIDTHS = [len(e) + 1 for e in EDGES.values()]
OFFSETS = np.cumsum([0, *WIDTHS])[:-1]
BINS = int(sum(WIDTHS))

_SPACE, _UPPER, _DIGIT, _SYMBOL, _PIPE, _SHOUT, _HIGH, _STOP = (1 << i for i in range(8))


def _classes() -> np.ndarray:
    kind = np.zeros(256, np.uint8)
    for chars, bit in ((b" \t\n\v\f\r", _SPACE), (bytes(range(65, 91)), _UPPER), (b"0123456789", _DIGIT), (b"#*$%&|<>{}[]\\^~", _SYMBOL), (b"|", _PIPE), (b"!?", _SHOUT), (b".,;:", _STOP)):
        kind[np.frombuffer(chars, np.uint8)] |= bit
    kind[128:] |= _HIGH
    return kind


_KIND = _classes()
_ODD = np.uint64(0x9E3779B97F4A7C15)
#: Function words of a few languages that mark running text. Fixed values.
STOP_WORDS = "the of and to in a is that it for on with as was at by this be are from or an not you der die das und ist nicht ein eine den mit zu von im auf für sich dem des als le la les de des et un une du en est que qui pour dans sur par au avec el los las y del se una por con no su al lo es para".split()


def _sums(values: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    total = np.concatenate(([0], np.cumsum(values, dtype=np.int64)))
    return total[ends] - total[starts]


def _word_hashes(low: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """A hash per word that does not depend on its place: bytes weighed by powers, the word's first power divided out."""
    with np.errstate(over="ignore"):
        powers = np.cumprod(np.full(int(np.max(ends - starts, initial=1)), _ODD))
        at = np.arange(len(low))
        word = np.repeat(np.arange(len(starts)), ends - starts)
        inside = np.repeat(starts, ends - starts)
        where = inside + (np.arange(len(word)) - np.repeat(np.cumsum(ends - starts) - (ends - starts), ends - starts))
        weighed = (low[where].astype(np.uint64) + np.uint64(1)) * powers[(at[where] - inside)]
        total = np.concatenate(([np.uint64(0)], np.cumsum(weighed)))
        lengths = np.cumsum(ends - starts)
        out = total[lengths] - total[lengths - (ends - starts)]
        return (out ^ (out >> np.uint64(31))) * np.uint64(0xBF58476D1CE4E5B9)


def _hash_words(words: list[bytes]) -> np.ndarray:
    joined = b" ".join(words)
    ends = np.cumsum([len(w) + 1 for w in words]) - 1
    return _word_hashes(np.frombuffer(joined, np.uint8), ends - np.array([len(w) for w in words]), ends)


_STOP_HASHES = np.sort(_hash_words([w.encode() for w in STOP_WORDS]))


def _distinct(groups: np.ndarray, hashes: np.ndarray, n: int) -> np.ndarray:
    """How many different hashes each group has."""
    with np.errstate(over="ignore"):
        _, first = np.unique(hashes * np.uint64(2654435769) ^ (groups.astype(np.uint64) * _ODD), return_index=True)
    return np.bincount(groups[first], minlength=n)


#: What is counted in a line, in this order; all of it adds up over the parts of a line that is cut between words.
_COUNTED = ("length", "words", "inked", "upper", "digit", "symbol", "pipe", "shout", "high", "stop")


@dataclass
class _Lines:
    """Lines as counted: the counts, the sums of their words' hashes plain and weighed by place, and whether they end a sentence."""

    counts: np.ndarray
    plain: np.ndarray
    placed: np.ndarray
    ended: np.ndarray
    line_of: np.ndarray
    hashes: np.ndarray
    ends: np.ndarray


def _count(joined: bytes) -> _Lines:
    """Counts of the lines of joined, which ends with a line end."""
    data = np.frombuffer(joined, np.uint8)
    kind = _KIND[data]
    ends = np.flatnonzero(data == 10)
    starts = np.concatenate(([0], ends[:-1] + 1))
    n, length = len(ends), ends - starts
    space = (kind & _SPACE) > 0
    word_at = np.flatnonzero(~space & np.concatenate(([True], space[:-1])))
    word_end = np.flatnonzero(space & np.concatenate(([False], ~space[:-1])))
    line_of = np.searchsorted(ends, word_at)
    words = np.bincount(line_of, minlength=n)
    low = data + np.where((kind & _UPPER) > 0, 32, 0).astype(np.uint8)
    trimmed = word_end - ((kind[word_end - 1] & (_STOP | _SHOUT)) > 0) if len(word_end) else word_end
    hashes = _word_hashes(low, word_at, np.maximum(trimmed, word_at + 1))
    stop = np.bincount(line_of, weights=np.isin(hashes, _STOP_HASHES), minlength=n).astype(np.int64)
    counts = np.stack([length, words, _sums(~space, starts, ends), *[_sums((kind & bit) > 0, starts, ends) for bit in (_UPPER, _DIGIT, _SYMBOL, _PIPE, _SHOUT, _HIGH)], stop], axis=1)
    reach, zero = np.cumsum(words), np.zeros(1, np.uint64)
    with np.errstate(over="ignore"):
        place = (np.arange(len(hashes)) - (reach - words)[line_of] + 1).astype(np.uint64)
        plain, placed = (np.concatenate((zero, np.cumsum(x, dtype=np.uint64))) for x in (hashes, hashes * place))
        plain, placed = plain[reach] - plain[reach - words], placed[reach] - placed[reach - words]
    ended = (length > 0) & np.isin(data[np.maximum(ends - 1, 0)], (46, 33, 63))
    return _Lines(counts, plain, placed, ended, line_of, hashes, ends)


def _binned(counts: np.ndarray, placed: np.ndarray, ended: np.ndarray, distinct: np.ndarray, text_distinct: np.ndarray, text_of: np.ndarray, texts: int) -> np.ndarray:
    """Feature ids of lines, given how many different words each line and each text has."""
    count = dict(zip(_COUNTED, counts.T))
    chars, some = np.maximum(count["length"], 1), np.maximum(count["words"], 1)
    text_words = np.maximum(np.bincount(text_of, weights=count["words"], minlength=texts), 1)
    with np.errstate(over="ignore"):
        line_hash = placed ^ (text_of.astype(np.uint64) * _ODD)
    order = np.argsort(line_hash, kind="stable")
    seen = np.zeros(len(counts), bool)
    seen[order[1:]] = line_hash[order[1:]] == line_hash[order[:-1]]
    seen &= count["words"] > 0
    values = (
        np.log1p(count["words"]), count["inked"] / some, *[count[name] / chars for name in ("upper", "digit", "symbol", "pipe", "shout")],
        count["stop"] / some, count["high"] / chars, distinct / some, ended, seen, (text_distinct / text_words)[text_of],
    )
    bins = np.stack([np.digitize(v.astype(float), e) + o for v, e, o in zip(values, EDGES.values(), OFFSETS)], axis=1)
    return bins.astype(np.int16)


def line_bins(texts: list[bytes]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(bins of every line as rows of feature ids, bytes of every line, lines of every text). A text has a line at least."""
    found = _count(b"\n".join(texts) + b"\n")
    text_ends = np.cumsum([len(t) + 1 for t in texts])
    per_text = np.diff(np.searchsorted(found.ends, text_ends, "left"), prepend=0)
    text_of = np.repeat(np.arange(len(texts)), per_text)
    distinct = _distinct(found.line_of, found.hashes, len(found.ends))
    text_distinct = _distinct(text_of[found.line_of], found.hashes, len(texts))
    bins = _binned(found.counts, found.placed, found.ended, distinct, text_distinct, text_of, len(texts))
    return bins, found.counts[:, 0], per_text


#: Bytes of one text that are held as arrays at a time; a part also ends behind a word, however long.
PART = 1 << 20
_GAP = re.compile(rb"[\x20\x09-\x0D]")


def _parts(text: bytes, most: int) -> Iterator[tuple[bytes, str]]:
    """(part, how it ends) of the text, cut behind a "line" end or else behind the white space of a "word"; the "last" one ends the text."""
    at = 0
    while len(text) - at > most:
        end = text.rfind(b"\n", at, at + most) + 1
        if end <= at:
            gap = _GAP.search(text, at + most)
            if gap is None:
                break
            end = gap.end()
        yield text[at:end], "line" if text[end - 1] == 10 else "word"
        at = end
    yield text[at:], "last"


def long_line_bins(text: bytes, part: int | None = None) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """What line_bins gives for one text, from counts of its parts: a line cut between words is put together again."""
    counts, placed, ended, distinct = [], [], [], []
    seen = open_words = np.empty(0, np.uint64)
    held: tuple | None = None  # the line that the last part left open
    for piece, how in _parts(text, part or PART):
        found = _count(piece if how == "line" else piece + b"\n")
        seen = np.union1d(seen, found.hashes)
        c, p, e = found.counts.copy(), found.placed.copy(), found.ended.copy()
        d = _distinct(found.line_of, found.hashes, len(c))
        first_words = np.unique(found.hashes[found.line_of == 0])
        if held is not None:
            with np.errstate(over="ignore"):
                p[0] += held[1] + np.uint64(int(held[0][1])) * found.plain[0]
            e[0] = e[0] if c[0, 0] else held[2]
            c[0] += held[0]
            first_words = np.union1d(open_words, first_words)
            d[0] = len(first_words)
        if how != "word":
            held, last = None, len(c)
        else:
            last = len(c) - 1
            held = (c[last], p[last], e[last])
            open_words = first_words if last == 0 else np.unique(found.hashes[found.line_of == last])
        counts.append(c[:last])
        placed.append(p[:last])
        ended.append(e[:last])
        distinct.append(d[:last])
    all_counts = np.concatenate(counts)
    n = len(all_counts)
    bins = _binned(all_counts, np.concatenate(placed), np.concatenate(ended), np.concatenate(distinct), np.array([len(seen)]), np.zeros(n, np.int64), 1)
    return bins, all_counts[:, 0], np.array([n], np.int64)


def bounded_line_bins(texts: list[bytes]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """line_bins in bounded memory: texts above PART bytes are counted part by part, with the same result."""
    if all(len(t) <= PART for t in texts):
        return line_bins(texts)
    found = [long_line_bins(t) if len(t) > PART else line_bins([t]) for t in texts]
    return tuple(np.concatenate([f[i] for f in found]) for i in range(3))
