"""Statistics of a whole text, from its bytes and words; shared by the quality models."""

from __future__ import annotations

from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa

NAMES = ["log_bytes", "log_words", "letters", "upper", "digits", "spaces", "newlines", "stops", "commas", "symbols", "non_ascii", "word_bytes", "long_words", "short_words", "distinct_words", "top_word", "top_five", "distinct_lines", "line_bytes", "ends_plain", "caps_words", "marked_words", "pipes", "exclaims"]
_B = {n: np.zeros(256, dtype=bool) for n in ("letters", "upper", "symbols")}
for _c in range(256):
    _t = chr(_c)
    _B["letters"][_c] = _c < 128 and _t.isalpha()
    _B["upper"][_c] = _c < 128 and _t.isupper()
    _B["symbols"][_c] = 32 < _c < 127 and not _t.isalnum() and _t not in ".,;:'\"-()!?"


def statistics(text: str | None) -> list[float]:
    """Values of NAMES; zeros for null and empty texts. Shares lie in 0..1."""
    raw = text.encode() if text else b""
    if not raw:
        return [0.0] * len(NAMES)
    seen = np.bincount(np.frombuffer(raw, dtype=np.uint8), minlength=256)
    size, words, lines = len(raw), raw.split(), raw.split(b"\n")
    tally = Counter(words)
    lengths = np.fromiter(map(len, words), dtype=np.int64, count=len(words)) if words else np.zeros(1, np.int64)
    n, top = max(1, len(words)), [c for _, c in tally.most_common(5)] or [0]
    caps = sum(c for w, c in tally.items() if w.isupper())
    marked = sum(c for w, c in tally.items() if len(w) > 2 and not w[-1:].isalnum() and w[-1] < 128 and w[-2:-1] and not w[-2:-1].isalnum() and w[-2] < 128)
    share = lambda *bytes_: float(sum(seen[b] for b in bytes_)) / size
    return [
        float(np.log1p(size)), float(np.log1p(len(words))), float(seen[_B["letters"]].sum() / size), float(seen[_B["upper"]].sum() / size), float(seen[48:58].sum() / size),
        share(32, 9), share(10), share(46), share(44), float(seen[_B["symbols"]].sum() / size), float(seen[128:].sum() / size),
        float(lengths.mean()), float((lengths > 12).sum() / n), float((lengths < 3).sum() / n), len(tally) / n, top[0] / n, sum(top) / n,
        len(set(lines)) / len(lines), float(np.log1p(size / len(lines))), float(raw.rstrip()[-1:] in (b".", b"?")), caps / n, marked / n, share(124), share(33),
    ]


def statistic_batches(batches: Iterator[pa.RecordBatch], id_name: str) -> Iterator[pa.RecordBatch]:
    """(id, one double per statistic) for batches of (id, text)."""
    for batch in batches:
        values = np.array([statistics(t) for t in batch.column(1).to_pylist()], dtype=np.float64).reshape(-1, len(NAMES))
        yield pa.RecordBatch.from_arrays([batch.column(0), *(pa.array(values[:, i]) for i in range(len(NAMES)))], names=[id_name, *NAMES])
