"""Main text of web pages by a recurrent block labeller.

A page is read as its sequence of leaf blocks. Each block becomes a vector: hashed tag
path (tags and name words of all open elements, the innermost apart), hashed words, and a
few shapes (length, share of links, place). A bidirectional LSTM in NumPy reads the whole
sequence, so every block is judged in the context of the whole document; a block's own
vector reaches the output through it only. The model learns
from invented pages with known labels (``html_pages``), once per process, and is
broadcast; pages are labelled in batches of similar length.

Defined results: null, empty and text-less pages give empty text; unclosed tags, stray
ends, scripts and comments are tolerated; a page of any length is read whole; repeated
rows and urls are extracted each; an empty table gives an empty one; further columns are
not read.
"""

from __future__ import annotations

from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from . import textvec as tv
from .html_blocks import Block, blocks
from .html_pages import page

PATH_CELLS, WORD_CELLS, SHAPES, HIDDEN = 192, 48, 6, 12
STEP_BLOCKS = 20_000


@lru_cache(100_000)
def _path_cell(word: str) -> int:
    return int(tv.span_hash(np.array([ord(c) for c in word], np.uint32), np.array([0]), np.array([len(word)]))[0]) % PATH_CELLS


@lru_cache(100_000)
def path_vector(path: tuple[str, ...]) -> np.ndarray:
    """Every tag and name word on the path, and again those of the innermost elements."""
    words = [f"{'tag' if i == 0 else 'name'} {w}" for entry in path for i, w in enumerate(entry.split())]
    last = [f"leaf {w}" for w in " ".join(path[-1:]).split()] + [f"above {w}" for w in " ".join(path[-2:-1]).split()]
    out = np.zeros(PATH_CELLS, np.float32)
    out[[_path_cell(w) for w in words + last]] = 1
    return out


def vectors(flat: list[Block], place: np.ndarray) -> np.ndarray:
    """One row for every block; ``place`` is where in its page it stands, from 0 to 1."""
    n = len(flat)
    out = np.zeros((n, PATH_CELLS + WORD_CELLS + SHAPES), np.float32)
    if not n:
        return out
    for i, b in enumerate(flat):
        out[i, :PATH_CELLS] = path_vector(b.path)
    h, at = tv.words([b.text for b in flat])
    count = np.diff(at)
    cells = np.repeat(np.arange(n), count) * WORD_CELLS + (h % np.uint64(WORD_CELLS)).astype(np.int64)
    bag = np.bincount(cells, minlength=n * WORD_CELLS).reshape(n, WORD_CELLS)
    out[:, PATH_CELLS : PATH_CELLS + WORD_CELLS] = bag / np.sqrt(np.maximum(count, 1))[:, None]
    chars = np.array([len(b.text) for b in flat])
    ended = np.array([b.text[-1] in ".!?:;\"'" for b in flat])
    shapes = [np.log1p(chars) / 5, np.array([b.linked for b in flat]) / np.maximum(chars, 1), place, np.log1p(count) / 3, ended, np.array([len(b.path) for b in flat]) / 10]
    out[:, PATH_CELLS + WORD_CELLS :] = np.stack(shapes, 1)
    return out


def places(pages: list[list[Block]]) -> np.ndarray:
    return np.concatenate([np.zeros(0), *(np.arange(len(p)) / max(1, len(p) - 1) for p in pages)])


def _padded(sizes: list[int]) -> tuple[np.ndarray, np.ndarray]:
    """Row numbers (pages x steps; len(rows) where there is none), forwards and backwards."""
    starts, longest, total = np.concatenate([[0], np.cumsum(sizes)]), max(sizes), sum(sizes)
    ahead = np.full((len(sizes), longest), total)
    back = ahead.copy()
    for i, n in enumerate(sizes):
        ahead[i, :n] = np.arange(starts[i], starts[i] + n)
        back[i, :n] = ahead[i, :n][::-1]
    return ahead, back


def _sigmoid(x):
    return 1 / (1 + np.exp(-x))


def _gates(x: np.ndarray, w: dict) -> dict[str, np.ndarray]:
    """What each block adds to the gates, in both directions."""
    return {d: x @ w["x" + d] + w["b" + d] for d in "fr"}


def _read(gates: np.ndarray, order: np.ndarray, w: dict, d: str, keep: list | None = None) -> np.ndarray:
    """Hidden state at each block, read in ``order``; ``keep`` gets what training needs."""
    H = w["h" + d].shape[0]
    gates = np.concatenate([gates, np.zeros((1, 4 * H), gates.dtype)])
    out = np.zeros((len(gates), H), gates.dtype)
    h = np.zeros((len(order), H), gates.dtype)
    c = h.copy()
    for t in range(order.shape[1]):
        rows = order[:, t]
        z = gates[rows] + h @ w["h" + d]
        s = _sigmoid(z[:, : 3 * H])
        g = np.tanh(z[:, 3 * H :])
        before_h, before_c = h, c
        c = s[:, H : 2 * H] * before_c + s[:, :H] * g
        u = np.tanh(c)
        h = s[:, 2 * H :] * u
        out[rows] = h
        if keep is not None:
            keep.append((rows, s, g, u, before_h, before_c))
    return out[:-1]


def logits(gates: dict[str, np.ndarray], sizes: list[int], w: dict) -> np.ndarray:
    """Every block's vote passes through the recurrence: there is no other way to the output."""
    ahead, back = _padded(sizes)
    return np.concatenate([_read(gates["f"], ahead, w, "f"), _read(gates["r"], back, w, "r")], 1) @ w["o"] + w["bias"]


def _gradients(x, y, sizes, w):
    ahead, back = _padded(sizes)
    H, grads, kept = HIDDEN, {}, {"f": [], "r": []}
    gates = _gates(x, w)
    hidden = np.concatenate([_read(gates["f"], ahead, w, "f", kept["f"]), _read(gates["r"], back, w, "r", kept["r"])], 1)
    z = hidden @ w["o"] + w["bias"]
    dz = (_sigmoid(z) - y) / len(y)
    grads["o"], grads["bias"] = hidden.T @ dz, dz.sum()
    dh_all = np.concatenate([np.outer(dz, w["o"]), np.zeros((1, 2 * H))])
    for d, part in (("f", slice(0, H)), ("r", slice(H, 2 * H))):
        dgate = np.zeros((len(x) + 1, 4 * H))
        dwh = np.zeros_like(w["h" + d])
        dh_next = np.zeros((len(sizes), H))
        dc_next = dh_next.copy()
        for rows, s, g, u, before_h, before_c in reversed(kept[d]):
            live = (rows < len(x))[:, None]
            i, f, o = s[:, :H], s[:, H : 2 * H], s[:, 2 * H :]
            dh = dh_all[rows, part] + dh_next
            dc = dc_next + dh * o * (1 - u * u)
            da = np.concatenate([dc * g * i * (1 - i), dc * before_c * f * (1 - f), dh * u * o * (1 - o), dc * i * (1 - g * g)], 1) * live
            dgate[rows] = da
            dwh += before_h.T @ da
            dh_next = np.where(live, da @ w["h" + d].T, dh_next)
            dc_next = np.where(live, dc * f, dc_next)
        dgate = dgate[:-1]
        grads["x" + d], grads["b" + d], grads["h" + d] = x.T @ dgate, dgate.sum(0), dwh
    return grads


@lru_cache(2)
def trained(pages: int = 1200, rounds: int = 12, seed: int = 5) -> dict:
    """Weights learned from invented pages 0 .. pages - 1."""
    rng = np.random.default_rng(seed)
    cases = []
    for k in range(pages):
        html, labels = page(k)
        found = blocks(html)
        if len(found) == len(labels):
            cases.append((found, np.array(labels, np.float64)))
    D, H = PATH_CELLS + WORD_CELLS + SHAPES, HIDDEN
    w = {"o": rng.normal(0, 0.1, 2 * H), "bias": np.zeros(())}
    for d in "fr":
        w["x" + d], w["h" + d], w["b" + d] = rng.normal(0, 0.08, (D, 4 * H)), rng.normal(0, 0.2, (H, 4 * H)), np.zeros(4 * H)
        w["b" + d][H : 2 * H] = 1
    xs = [vectors(c[0], places([c[0]])).astype(np.float64) for c in cases]
    first, second, t = {k: 0.0 for k in w}, {k: 0.0 for k in w}, 0
    for r in range(rounds):
        order = rng.permutation(len(cases))
        for a in range(0, len(order), 32):
            own = sorted(order[a : a + 32], key=lambda i: len(xs[i]))
            x = np.concatenate([xs[i] for i in own])
            x[:, :PATH_CELLS] *= rng.random((len(x), PATH_CELLS)) > 0.1  # no single name may decide
            g = _gradients(x, np.concatenate([cases[i][1] for i in own]), [len(xs[i]) for i in own], w)
            t += 1
            rate = 0.01 * (1 - r / rounds)
            for k in w:
                first[k] = 0.9 * first[k] + 0.1 * g[k]
                second[k] = 0.999 * second[k] + 0.001 * g[k] ** 2
                w[k] = w[k] - rate * (first[k] / (1 - 0.9**t)) / (np.sqrt(second[k] / (1 - 0.999**t)) + 1e-8)
    return {k: np.asarray(v, np.float32) for k, v in w.items()}


def label(pages: list[list[Block]], w: dict) -> list[np.ndarray]:
    """For each page, which of its blocks are main text."""
    out: list[np.ndarray] = [np.zeros(0, bool)] * len(pages)
    order = sorted((i for i, p in enumerate(pages) if p), key=lambda i: len(pages[i]))
    a = 0
    while a < len(order):
        b = a + 1
        while b < len(order) and (b - a + 1) * len(pages[order[b]]) <= STEP_BLOCKS:
            b += 1
        own = order[a:b]
        sizes = [len(pages[i]) for i in own]
        flat, place = [block for i in own for block in pages[i]], places([pages[i] for i in own])
        # a page of any number of blocks: their vectors are made and summed up in slices
        parts = [_gates(vectors(flat[s : s + STEP_BLOCKS], place[s : s + STEP_BLOCKS]), w) for s in range(0, len(flat), STEP_BLOCKS)]
        yes = logits({d: np.concatenate([p[d] for p in parts]) for d in "fr"}, sizes, w) > 0
        for i, part in zip(own, np.split(yes, np.cumsum(sizes)[:-1]), strict=True):
            out[i] = part
        a = b
    return out


def main_texts(htmls: list[str], w: dict) -> list[tuple[str, int, int]]:
    """Text, blocks and kept blocks of each page."""
    pages = [blocks(h) for h in htmls]
    return [("\n\n".join(b.text for b, k in zip(p, kept, strict=True) if k), len(p), int(kept.sum())) for p, kept in zip(pages, label(pages, w), strict=True)]


def extract(pages: DataFrame, w: dict | None = None) -> DataFrame:
    """page_id, url, text, n_chars, n_blocks, n_kept."""
    held = pages.sparkSession.sparkContext.broadcast(w or trained())

    def run(batches):
        for batch in batches:
            htmls = tv.text_column(batch, "html")
            found = [x for a, b in tv.spans_by_size([len(h) for h in htmls], 10 * tv.BATCH_CHARS) for x in main_texts(htmls[a:b], held.value)]
            texts, n, kept = ([f[k] for f in found] for k in range(3))
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(texts, pa.string()), pa.array([len(t) for t in texts], pa.int64()), pa.array(n, pa.int32()), pa.array(kept, pa.int32())], ["page_id", "url", "text", "n_chars", "n_blocks", "n_kept"])

    kind = pages.schema["page_id"].dataType.simpleString()
    return pages.select("page_id", "url", "html").mapInArrow(run, f"page_id {kind}, url string, text string, n_chars long, n_blocks int, n_kept int")
