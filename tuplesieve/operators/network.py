"""The classifier over tuples: slot vectors, one dense layer, a sigmoid head, in numpy.

Small vocabularies have a vector for each value; large ones a recurrent network with gated units over characters,
whose last state is the slot vector. Every slot has a vector of its own for the wildcard."""

from __future__ import annotations

from dataclasses import dataclass, field
from hashlib import blake2b

import numpy as np

WILD = 0


def sigmoid(z):
    return 0.5 * (1 + np.tanh(0.5 * z))


def first_vectors(values, dim: int) -> np.ndarray:
    """Normal vectors drawn by the values' hashes alone, so that they are the same wherever they are drawn."""
    raw = [blake2b(b"" if v is None else b"v" + v.encode("utf-8", "surrogatepass"), digest_size=8).digest() for v in values]
    x = np.frombuffer(b"".join(raw), np.uint64)[:, None] + np.arange(1, 2 * dim + 1, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15)
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    u = ((x ^ (x >> np.uint64(31))) >> np.uint64(11)) / 2.0**53
    normal = 0.3 * np.sqrt(-2 * np.log1p(-u[:, :dim])) * np.cos(2 * np.pi * u[:, dim:])
    return normal.astype(np.float32).astype(np.float64)


@dataclass
class Slot:
    """One attribute's encoder: "lookup" with its values in order, or "gru" with its characters. A recurrent encoder
    reads whole values; max_chars makes it read their beginnings only, so that values alike in these share a vector.

    drawn: a lookup whose vectors start as first_vectors(). Then values holds those that training moves; the `rest` of
    the dictionary, which training never sees, keeps the vectors drawn for it, and they are part of the model's size."""

    attr: str
    kind: str
    values: list[str] = field(default_factory=list)
    chars: str = ""
    max_chars: int | None = None
    drawn: bool = False
    rest: int = 0
    rest_bytes: int = 0

    def ids(self, values) -> np.ndarray:
        """Rows of a lookup: 0 for the wildcard is given by the caller; -1 for an unknown value, which has no row."""
        table = {v: i + 1 for i, v in enumerate(self.values)}
        return np.array([table.get(v, -1) for v in values], np.int64)

    def spell(self, values) -> tuple[np.ndarray, np.ndarray]:
        """Character codes (0 pads, 1 unknown) and lengths; NULL is the empty string with a leading unknown."""
        table = {c: i + 2 for i, c in enumerate(self.chars)}
        words = ["\0" if v is None else v[: self.max_chars] for v in values]
        codes = np.zeros((len(words), max([1, *map(len, words)])), np.int64)
        for i, w in enumerate(words):
            codes[i, : len(w)] = [table.get(c, 1) for c in w]
        return codes, np.array([len(w) for w in words])


def gru_forward(p: dict, codes: np.ndarray, lengths: np.ndarray):
    """Last states (n, dim) and what backward needs. Gates: update u, reset r; candidate c; state u*s + (1-u)*c."""
    n, top = codes.shape
    dim = p["U"].shape[0]
    state, trace = np.zeros((n, dim)), []
    for t in range(top):
        x = p["chars"][codes[:, t]]
        gates = x @ p["W"][:, : 2 * dim] + state @ p["U"][:, : 2 * dim] + p["b"][: 2 * dim]
        u, r = sigmoid(gates[:, :dim]), sigmoid(gates[:, dim:])
        c = np.tanh(x @ p["W"][:, 2 * dim :] + (r * state) @ p["U"][:, 2 * dim :] + p["b"][2 * dim :])
        live = (t < lengths)[:, None]
        trace.append((x, u, r, c, state, live))
        state = np.where(live, u * state + (1 - u) * c, state)
    return state, (codes, trace)


def gru_backward(p: dict, saved, grad: np.ndarray) -> dict:
    codes, trace = saved
    dim = p["U"].shape[0]
    g = {k: np.zeros_like(v, np.float64) for k, v in p.items()}
    for t in range(len(trace) - 1, -1, -1):
        x, u, r, c, before, live = trace[t]
        d = np.where(live, grad, 0)
        du, dc = d * (before - c) * u * (1 - u), d * (1 - u) * (1 - c * c)
        back = dc @ p["U"][:, 2 * dim :].T
        dr = back * before * r * (1 - r)
        gates = np.hstack([du, dr, dc])
        g["W"] += x.T @ gates
        g["b"] += gates.sum(0)
        g["U"][:, : 2 * dim] += before.T @ gates[:, : 2 * dim]
        g["U"][:, 2 * dim :] += (r * before).T @ dc
        np.add.at(g["chars"], codes[:, t], gates @ p["W"].T)
        grad = np.where(live, d * u + back * r + gates[:, : 2 * dim] @ p["U"][:, : 2 * dim].T, grad)
    return g


class TupleNet:
    """Parameters by name; all arithmetic in float64 over float32 parameters."""

    def __init__(self, slots: list[Slot], dim: int = 8, hidden: int = 32, char_dim: int = 8, seed: int = 0, params: dict | None = None):
        self.slots, self.dim, self.hidden = slots, dim, hidden
        rng = np.random.default_rng(seed)
        normal = lambda *shape, scale: rng.normal(0, scale, shape)
        self.params = params or {}
        if params is None:
            for s in slots:
                rows = len(s.values) + 1 if s.kind == "lookup" else 1
                self.params[f"{s.attr}.rows"] = np.vstack([normal(1, dim, scale=0.3), first_vectors(s.values, dim)]) if s.drawn else normal(rows, dim, scale=0.3)
                self.params[f"{s.attr}.dense"] = normal(dim, hidden, scale=np.sqrt(2 / (dim * len(slots))))
                if s.kind == "gru":
                    self.params[f"{s.attr}.chars"] = normal(len(s.chars) + 2, char_dim, scale=0.5)
                    self.params[f"{s.attr}.W"] = normal(char_dim, 3 * dim, scale=1 / np.sqrt(char_dim))
                    self.params[f"{s.attr}.U"] = normal(dim, 3 * dim, scale=1 / np.sqrt(dim))
                    self.params[f"{s.attr}.b"] = np.zeros(3 * dim)
            self.params["bias"] = np.zeros(hidden)
            self.params["head"] = normal(hidden, scale=np.sqrt(1 / hidden))
            self.params["offset"] = np.zeros(1)

    def rounded(self) -> TupleNet:
        """Float32 parameters as they are stored; scores before and after saving are then the same."""
        return TupleNet(self.slots, self.dim, self.hidden, params={k: v.astype(np.float32).astype(np.float64) for k, v in self.params.items()})

    @property
    def parameters(self) -> int:
        return sum(v.size for v in self.params.values()) + sum(s.rest * self.dim for s in self.slots)

    @property
    def dictionary_bytes(self) -> int:
        return sum(len((v or "").encode()) for s in self.slots for v in s.values) + sum(s.rest_bytes for s in self.slots)

    def _gru(self, slot: Slot) -> dict:
        return {k: self.params[f"{slot.attr}.{k}"] for k in ("chars", "W", "U", "b")}

    def vectors(self, slot: Slot, values: list):
        """(len(values), dim) and what backward needs; values are the specified ones. Unknown ones are zero; of a drawn
        dictionary, whose whole the network does not hold, the caller knows which are."""
        if slot.kind == "gru":
            return gru_forward(self._gru(slot), *slot.spell(values))
        ids = slot.ids(values)
        if slot.drawn:
            made = self.params[f"{slot.attr}.rows"][ids]
            made[ids < 0] = first_vectors([v for v, i in zip(values, ids.tolist()) if i < 0], self.dim)
            return made, ids
        return np.where(ids[:, None] < 0, 0.0, self.params[f"{slot.attr}.rows"][ids]), ids

    def forward(self, columns: dict[str, tuple[np.ndarray, list]]):
        """columns: attr -> (index into distinct values or -1 for the wildcard, distinct values). Returns logits."""
        total, saved = self.params["bias"][None, :], {}
        for s in self.slots:
            index, values = columns[s.attr]
            rows, trace = self.vectors(s, values) if values else (np.zeros((0, self.dim)), None)
            table = np.vstack([rows, self.params[f"{s.attr}.rows"][WILD][None]])
            total = total + (table @ self.params[f"{s.attr}.dense"])[index]
            saved[s.attr] = (index, table, trace)
        active = np.maximum(total, 0)
        return active @ self.params["head"] + self.params["offset"][0], (saved, active)

    def backward(self, saved, grad: np.ndarray) -> dict:
        slots, active = saved
        g = {"head": active.T @ grad, "offset": np.array([grad.sum()])}
        d = grad[:, None] * self.params["head"][None] * (active > 0)
        g["bias"] = d.sum(0)
        for s in self.slots:
            index, table, trace = slots[s.attr]
            by_value = np.zeros((len(table), self.hidden))
            np.add.at(by_value, index, d)  # -1 is the last row: the wildcard
            g[f"{s.attr}.dense"] = table.T @ by_value
            back = by_value @ self.params[f"{s.attr}.dense"].T
            rows = np.zeros_like(self.params[f"{s.attr}.rows"], np.float64)
            rows[WILD] += back[-1]
            if s.kind == "lookup" and trace is not None:
                known = trace >= 0
                np.add.at(rows, trace[known], back[:-1][known])
            elif trace is not None:
                g |= {f"{s.attr}.{k}": v for k, v in gru_backward(self._gru(s), trace, back[:-1]).items()}
            g[f"{s.attr}.rows"] = rows
        return g


def columns_of(batch: dict[str, list], masks: np.ndarray, attrs) -> dict[str, tuple[np.ndarray, list]]:
    """Distinct values of each slot and their index; wildcards by the mask."""
    k, out = len(attrs), {}
    for i, a in enumerate(attrs):
        wild = (masks >> (k - 1 - i)) & 1 == 1
        place: dict = {}
        index = np.array([-1 if w else place.setdefault(v, len(place)) for v, w in zip(batch[a], wild)], np.int64)
        out[a] = (index, list(place))
    return out
