"""A small causal self-attention model over subword ids, in numpy, joined with counts of word prefixes.

A token is a subword id in one of two roles: it starts a word (or ends the text), or it continues one. One attention
layer over the window gives a distribution over all tokens: a class of the next token, and the token within its class
by its counts. After the prefix of a word that the training texts have, that distribution is mixed with the counts of
what follows the prefix; the more often a prefix was seen, the less weight the layer has. All parts are proper
distributions over tokens, and so is the mixture.

Embeddings are the leading singular directions of the counts of tokens after buckets of the token before; classes
group tokens of like counts. The layer itself is trained by gradient steps on windows of ``WINDOW`` targets.
Long sequences are scored in overlapping windows that move by ``STRIDE``: each token is scored once, by the first
window that holds it, and all windows of a slice go through one batched masked attention.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np

WINDOW, STRIDE, WIDTH, BUCKETS = 16, 12, 8, 256
#: Weight of a token's share of its class against its counts after a bucket.
PRIOR = 30.0
#: Classes of each role.
OF_ROLE = 8
CLASSES = 2 * OF_ROLE
#: What a token never seen in its role counts, and the weight of the layer after a prefix: ``BACK * sqrt(count)``.
#: Chosen on a part of the training documents, never on held-out ones.
UNSEEN, BACK = 0.05, 1.0
START, INSIDE = 0, 1
MASK = np.triu(np.full((WINDOW, WINDOW), -1e9, np.float32), 1)


def bucket_of(ids: np.ndarray) -> np.ndarray:
    return (ids.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15) >> np.uint64(40)).astype(np.int64) & (BUCKETS - 1)


@dataclass
class Lexicon:
    """What the counts say of each token (role * size + id): its class, embedding, and probability in its class.

    That probability is one of the token alone for a starting token. For a continuing one it is one after the bucket of
    the id before: a table of buckets by seen ids, and one last column for each class of ids that were never seen.
    """

    size: int
    klass: np.ndarray
    embedding: np.ndarray
    within: np.ndarray
    column: np.ndarray
    after: np.ndarray

    def share(self, tokens: np.ndarray) -> np.ndarray:
        """Probability in its class of each token but the first, given the one before."""
        out = self.within[tokens[1:]]
        inside = np.flatnonzero(tokens[1:] >= self.size)
        out[inside] = self.after[bucket_of(tokens[inside] % self.size), self.column[tokens[inside + 1] - self.size]]
        return out


def lexicon(keys: np.ndarray, counts: np.ndarray, size: int) -> Lexicon:
    """From sparse counts keyed (role * size + id) * BUCKETS + bucket of the token before."""
    token, bucket = keys // BUCKETS, keys % BUCKETS
    total = np.bincount(token, counts, 2 * size)
    seen = np.flatnonzero(total)
    place = np.full(2 * size, -1)
    place[seen] = np.arange(len(seen))
    rows = np.bincount(place[token] * BUCKETS + bucket, counts, len(seen) * BUCKETS).reshape(-1, BUCKETS)
    rows = np.sqrt(rows / np.maximum(rows.sum(axis=1, keepdims=True), 1e-12)).astype(np.float32)
    klass = np.repeat([OF_ROLE - 1, CLASSES - 1], size)
    embedding = np.zeros((2 * size, WIDTH), np.float32)
    for role in (START, INSIDE):
        mine = (seen >= size) == role
        if mine.any():
            klass[seen[mine]] = role * OF_ROLE + _group(rows[mine], total[seen[mine]])
    if len(seen):
        heavy = rows * np.sqrt(total[seen] / total.sum())[:, None].astype(np.float32)
        _, vectors = np.linalg.eigh((heavy.T @ heavy).astype(np.float64))
        found = rows @ vectors[:, ::-1][:, : WIDTH - 1].astype(np.float32)
        centre = (found * total[seen][:, None]).sum(axis=0) / total.sum()
        found = found - centre.astype(np.float32)
        embedding[seen, : WIDTH - 1] = found / np.maximum(np.linalg.norm(found, axis=1, keepdims=True), 1e-6)
    embedding[size:, WIDTH - 1] = 1.0  # the role itself
    spread = np.bincount(klass, total + UNSEEN, CLASSES)
    within = (total + UNSEEN) / spread[klass]
    klass = klass.astype(np.int64)
    mine = np.flatnonzero(token >= size)
    known = seen[seen >= size]
    column = np.full(2 * size, -1)
    column[known] = np.arange(len(known))
    table = np.bincount(bucket[mine] * len(known) + column[token[mine]], counts[mine], BUCKETS * len(known)).astype(np.float32).reshape(BUCKETS, -1)
    own = klass[known] - OF_ROLE
    by_class = (table @ (own[:, None] == np.arange(OF_ROLE)).astype(np.float32)) + np.float32(PRIOR)
    table += (PRIOR * within[known]).astype(np.float32)
    table /= by_class[:, own]
    rest = (PRIOR * UNSEEN / np.maximum(spread[OF_ROLE:], 1e-9)).astype(np.float32) / by_class
    column = np.where(column[size:] >= 0, column[size:], len(known) + klass[size:] - OF_ROLE)
    return Lexicon(size, klass, embedding * 2, within, column, np.concatenate([table, rest], axis=1))


def _group(rows: np.ndarray, weight: np.ndarray, rounds: int = 12) -> np.ndarray:
    """k-means of the tokens' context profiles, started from the most frequent ones."""
    first = np.argsort(-weight, kind="stable")[:OF_ROLE]
    centre = rows[first]
    heavy = (rows * np.sqrt(weight)[:, None]).astype(np.float32)
    for _ in range(rounds):
        label = np.argmax(rows @ centre.T, axis=1)
        fresh = (label[:, None] == np.arange(len(first))).astype(np.float32).T @ heavy
        norm = np.linalg.norm(fresh, axis=1, keepdims=True)
        centre = np.where(norm > 0, fresh / np.maximum(norm, 1e-12), centre)
    return label


def start(seed: int = 3) -> dict[str, np.ndarray]:
    r = np.random.default_rng(seed)
    d = WIDTH
    make = lambda *s: r.normal(0, 1, s).astype(np.float32)
    return {
        "p": make(WINDOW, d) * 0.02, "q": make(d, d) * 0.2, "k": make(d, d) * 0.2, "v": make(d, d) * 0.2,
        "u": make(d, CLASSES) * 0.1, "w": make(d, CLASSES) * 0.1, "b": np.zeros(CLASSES, np.float32),
    }


def _attend(m: dict, embedded: np.ndarray):
    """Attention of windows (n, WINDOW, WIDTH); exponents are bounded, see ``tamed``."""
    n, d = len(embedded), WIDTH
    x = embedded + m["p"]
    qkv = (x.reshape(-1, d) @ np.concatenate([m["q"] * np.float32(d**-0.5), m["k"], m["v"]], axis=1)).reshape(n, WINDOW, 3 * d)
    q, k, v = qkv[:, :, :d], qkv[:, :, d : 2 * d], qkv[:, :, 2 * d :]
    s = np.matmul(q, k.transpose(0, 2, 1))
    s += MASK
    np.exp(s, out=s)
    s *= np.float32(1) / np.matmul(s, np.ones((WINDOW, 1), np.float32))
    return x, q, k, v, s, np.matmul(s, v)


def gradient(m: dict, embedded: np.ndarray, target: np.ndarray, weight: np.ndarray) -> tuple[float, dict]:
    """Mean loss (nats) over the classes of the targets, and its gradient; ``weight`` is 0 for padding."""
    x, q, k, v, a, h = _attend(m, embedded)
    n, d = len(x), WIDTH
    fx, fh = x.reshape(-1, d), h.reshape(-1, d)
    both = np.concatenate([fh, fx], axis=1)
    p = both @ np.concatenate([m["u"], m["w"]])
    p += m["b"]
    np.exp(p, out=p)
    p /= p @ np.ones((CLASSES, 1), p.dtype)
    count = max(1.0, float(weight.sum()))
    at = np.arange(len(p)), target.ravel()
    loss = float(-(np.log(np.maximum(p[at], 1e-30)) * weight.ravel()).sum()) / count
    p[at] -= 1
    p *= (weight.reshape(-1, 1) / count).astype(p.dtype)
    up = both.T @ p
    dh = (p @ m["u"].T).reshape(n, WINDOW, d)
    dv, da = np.matmul(a.transpose(0, 2, 1), dh), np.matmul(dh, v.transpose(0, 2, 1))
    mean = np.matmul((da * a), np.ones((WINDOW, 1), a.dtype))
    da -= mean
    da *= a
    dq, dk = np.matmul(da, k), np.matmul(da.transpose(0, 2, 1), q)
    dq *= np.float32(d**-0.5)
    dqkv = np.concatenate([dq, dk, dv], axis=2).reshape(-1, 3 * d)
    down = fx.T @ dqkv
    dx = dqkv @ np.concatenate([m["q"], m["k"], m["v"]], axis=1).T + p @ m["w"].T
    return loss, {"p": dx.reshape(n, WINDOW, d).sum(axis=0), "q": down[:, :d], "k": down[:, d : 2 * d], "v": down[:, 2 * d :], "u": up[:d], "w": up[d:], "b": p.sum(axis=0)}


class Adam:
    def __init__(self, m: dict, rate: float):
        self.m, self.rate, self.t = m, rate, 0
        self.a = {n: np.zeros_like(x) for n, x in m.items()}
        self.b = {n: np.zeros_like(x) for n, x in m.items()}

    def step(self, g: dict) -> None:
        self.t += 1
        scale = self.rate * np.sqrt(1 - 0.99**self.t) / (1 - 0.9**self.t)
        for n, x in g.items():
            self.a[n] += np.float32(0.1) * (x - self.a[n])
            self.b[n] += np.float32(0.01) * (x * x - self.b[n])
            self.m[n] -= np.float32(scale) * self.a[n] / (np.sqrt(self.b[n]) + np.float32(1e-8))


def windows_of(lengths: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """First context and number of targets of every training window; sequences lie end to end, targets are dealt once."""
    begins, n = np.cumsum(lengths) - lengths, lengths - 1
    times = -(-n // WINDOW)
    owner = np.repeat(np.arange(len(n)), times)
    nth = np.arange(len(owner)) - np.repeat(np.cumsum(times) - times, times)
    return begins[owner] + nth * WINDOW, np.minimum(WINDOW, n[owner] - nth * WINDOW)


def train_windows(m: dict, lex: Lexicon, parts, total: int, rate: float = 0.02, batch: int = 64, seed: int = 5) -> dict:
    """One pass over all windows of ``parts``, pairs (tokens, lengths), in steps of falling rate; ``total`` windows in all."""
    m = {n: x.copy() for n, x in m.items()}
    opt, rng, done = Adam(m, rate), np.random.default_rng(seed), 0
    ahead = np.arange(WINDOW)
    for tokens, lengths in parts:
        first, many = windows_of(lengths)
        order = rng.permutation(len(first))
        for a in range(0, len(order), batch):
            pick = order[a : a + batch]
            at = np.minimum(first[pick, None] + ahead, len(tokens) - 2)
            weight = (ahead < many[pick, None]).astype(np.float32)
            opt.rate = rate * max(0.05, 1 - done / max(1, total))
            opt.step(gradient(m, lex.embedding[tokens[at]], lex.klass[tokens[at + 1]], weight)[1])
            _bound(m)
            done += len(pick)
    return m


def _bound(m: dict) -> None:
    """Keeps what goes into exponentials small, so that neither training nor scoring needs a maximum."""
    reach = 3.0 + float(np.abs(m["p"]).max()) * WIDTH**0.5
    for names, most in ((("q", "k"), 50.0 * WIDTH**0.5 / reach**2), (("v", "u"), 25.0 / reach), (("w",), 25.0 / reach)):
        size = 1.0
        for n in names:
            size *= float((m[n] * m[n]).sum()) ** 0.5  # no spectral norm is larger
        if size > most:
            f = np.float32((most / size) ** (1 / len(names)))
            for n in names:
                m[n] *= f
    np.clip(m["b"], -10, 10, out=m["b"])
    np.clip(m["p"], -1, 1, out=m["p"])


def tamed(m: dict) -> dict:
    out = {n: x.copy() for n, x in m.items()}
    _bound(out)
    return out


def score(m: dict, lex: Lexicon, tokens: np.ndarray, lengths: np.ndarray, follows: np.ndarray, seen: np.ndarray, batch: int = 192) -> np.ndarray:
    """log10 probability of each sequence; sequences lie end to end, their first token is context only.

    For the token at i, ``seen[i]`` counts the prefix before it and ``follows[i]`` what follows: for a continuing token
    how often it does, for a starting one how often the prefix ends a word. A count of zero leaves all to the layer.
    """
    begins = np.cumsum(lengths) - lengths
    n = lengths - 1  # tokens to score
    windows = np.where(n > WINDOW, -(-(n - WINDOW) // STRIDE) + 1, np.minimum(n, 1))
    owner = np.repeat(np.arange(len(n)), windows)
    nth = np.arange(len(owner)) - np.repeat(np.cumsum(windows) - windows, windows)
    first = begins[owner] + nth * STRIDE
    room = n[owner] - nth * STRIDE  # tokens from here to the end
    klass, inside = lex.klass[tokens], tokens >= lex.size
    within = np.append(1.0, lex.share(tokens))
    back = BACK * np.sqrt(seen)
    back[seen == 0] = 1.0
    scale = 1.0 / (seen + back)
    from_counts, from_layer = follows * scale, back * scale
    out = np.zeros(len(n))
    step, skip = np.arange(WINDOW), WINDOW - STRIDE
    head = np.concatenate([m["u"], m["w"]])
    roles = np.zeros((CLASSES, 2), np.float32)
    roles[:, 0], roles[:OF_ROLE, 1] = 1, 1
    for group, low in ((nth == 0, 0), (nth > 0, skip)):
        where = np.flatnonzero(group)
        for a in range(0, len(where), batch):
            w = where[a : a + batch]
            at = np.minimum(first[w, None] + step, len(tokens) - 2)
            x, _, _, _, _, h = _attend(m, lex.embedding[tokens[at]])
            z = np.concatenate([h[:, low:], x[:, low:]], axis=2).reshape(-1, 2 * WIDTH) @ head
            z += m["b"]
            np.exp(z, out=z)
            to = at[:, low:].ravel() + 1
            hit = z[np.arange(len(z)), klass[to]].astype(np.float64) * within[to]
            sums = z @ roles
            layer = hit / sums[:, 0]
            counted = np.where(inside[to], 1.0, hit / sums[:, 1])
            got = np.log10(from_counts[to] * counted + from_layer[to] * layer).reshape(len(w), -1)
            got = np.where(step[low:] < room[w, None], got, 0.0)
            out += np.bincount(owner[w], got.sum(axis=1), len(n))
    return out
