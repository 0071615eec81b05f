"""The numeric kernel: two-mode steps in waves. A wave holds observations that share neither rotor nor anchor rows, so one vectorised
update of a wave equals its observations one after the other, whatever their order."""

from __future__ import annotations

import functools
import os
from collections.abc import Iterator

import numpy as np


def step_pair(u: np.ndarray, v: np.ndarray, z: np.ndarray, y: np.ndarray, step: float, reg: float | np.ndarray, reg_v: float | np.ndarray | None = None, l1: float = 0.0) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """New rotor rows, new anchor rows and the residuals before; all from the old values. Components are summed from the left.

    ``reg`` and ``reg_v`` weigh the squared norms of rotor and anchor rows (one number, or one for each row), ``l1`` absolute values.
    """
    parts = u * v * z
    guess = parts[:, 0]
    for r in range(1, u.shape[1]):
        guess = guess + parts[:, r]
    e = (guess - y)[:, None]
    du, dv = e * (v * z) + reg * u, e * (u * z) + (reg if reg_v is None else reg_v) * v
    if l1:
        du, dv = du + l1 * np.sign(u), dv + l1 * np.sign(v)
    return u - step * du, v - step * dv, e[:, 0]


class WaveNumbers:
    """Numbers the observations of a block in one pass: each goes into the wave after the last one of its rotor row and of its anchor row.

    The waves are kept between calls, so that a block may come in parts.
    """

    def __init__(self):
        self.free_rotor: dict[int, int] = {}
        self.free_anchor: dict[int, int] = {}

    def __call__(self, rotor: np.ndarray, anchor: np.ndarray) -> np.ndarray:
        free_r, free_a, out = self.free_rotor, self.free_anchor, []
        of_r, of_a, add = free_r.get, free_a.get, out.append
        for i, j in zip(rotor.tolist(), anchor.tolist(), strict=True):
            w, v = of_r(i, 0), of_a(j, 0)
            if v > w:
                w = v
            add(w)
            free_r[i] = free_a[j] = w + 1
        return np.array(out, np.int32)


def wave_numbers(rotor: np.ndarray, anchor: np.ndarray) -> np.ndarray:
    return WaveNumbers()(rotor, anchor)


class Constraint:
    """Projection of rows after each step."""

    def __init__(self, low: float | None = None, high: float | None = None, max_norm: float | None = None):
        self.low, self.high, self.max_norm = low, high, max_norm

    def project(self, rows: np.ndarray) -> np.ndarray:
        if self.low is not None or self.high is not None:
            rows = np.clip(rows, self.low, self.high)
        if self.max_norm is not None:
            size = np.sqrt((rows * rows).sum(1, keepdims=True))
            rows = rows * np.minimum(1.0, self.max_norm / np.maximum(size, 1e-300))
        return rows


def non_negative() -> Constraint:
    return Constraint(low=0.0)


#: Observations that are looked at at once.
STRETCH = 1 << 16
#: Observations a wave below which they are updated one after the other, as a call costs more than they do.
NARROW = 12


class Block:
    """A block's observations in the order of their waves, in memory."""

    def __init__(self, rotor: np.ndarray, anchor: np.ndarray, mirrors: list[np.ndarray], y: np.ndarray, waves: np.ndarray):
        self.columns, self.n = (rotor, anchor, mirrors, y, waves), len(y)

    def stretch(self, start: int, stop: int) -> tuple:
        rotor, anchor, mirrors, y, waves = self.columns
        return rotor[start:stop], anchor[start:stop], [m[start:stop] for m in mirrors], y[start:stop], waves[start:stop]


def row_kind(mirrors: int) -> np.dtype:
    """An observation as bytes."""
    return np.dtype([("rotor", np.int32), ("anchor", np.int32), *((f"m{k}", np.int32) for k in range(mirrors)), ("y", float), ("wave", np.int32)])


class StoredBlock:
    """The same in a file of this machine: what a sweep holds does not grow with the block."""

    def __init__(self, path: str, mirrors: int):
        self.path, self.mirrors, self.n = path, mirrors, 0
        self.kind = row_kind(mirrors)

    def append(self, rotor: np.ndarray, anchor: np.ndarray, mirrors: list[np.ndarray], y: np.ndarray, waves: np.ndarray) -> None:
        rows = np.empty(len(y), self.kind)
        for name, column in zip(self.kind.names, (rotor, anchor, *mirrors, y, waves), strict=True):
            rows[name] = column
        with open(self.path, "ab") as out:
            out.write(rows.tobytes())
        self.n += len(y)

    def put(self, start: int, data: bytes) -> None:
        """Rows as bytes, from row ``start`` on; parts may come in any order."""
        with open(self.path, "r+b" if self.n else "wb") as out:
            out.seek(start * self.kind.itemsize)
            out.write(data)
        self.n += memoryview(data).nbytes // self.kind.itemsize

    def stretch(self, start: int, stop: int) -> tuple:
        rows = np.fromfile(self.path, self.kind, stop - start, offset=start * self.kind.itemsize)
        index = lambda name: rows[name].astype(np.int64)
        return index("rotor"), index("anchor"), [index(f"m{k}") for k in range(self.mirrors)], rows["y"].copy(), rows["wave"].copy()


class BlockSorter:
    """Takes a block's observations in any order and gives them in the order of their waves and numbers; they lie in files, ``PART`` of them are held at once."""

    PART = 1 << 19

    def __init__(self, folder: str, mirrors: int):
        self.folder, self.mirrors, self.names = folder, mirrors, row_kind(mirrors).names
        self.kind = np.dtype([("place", np.int64), *((x, row_kind(mirrors)[x]) for x in self.names)])

    def deal(self, name: str, rows: np.ndarray) -> None:
        """To the file of their stretch of places."""
        part = rows["place"] // self.PART
        order = np.argsort(part, kind="stable")
        rows, part = rows[order], part[order]
        for cut in np.split(np.arange(len(rows)), np.flatnonzero(part[1:] != part[:-1]) + 1):
            if len(cut):
                with open(f"{self.folder}/{name}-{part[cut[0]]}", "ab") as out:
                    rows[cut[0] : cut[-1] + 1].tofile(out)

    def files(self, name: str) -> list[str]:
        return sorted((x for x in os.listdir(self.folder) if x.startswith(f"{name}-")), key=lambda x: int(x.rsplit("-", 1)[1]))

    def add(self, rotor: np.ndarray, anchor: np.ndarray, mirrors: list[np.ndarray], y: np.ndarray, obs_id: np.ndarray) -> None:
        rows = np.empty(len(y), self.kind)
        for name, column in zip(self.kind.names[:-1], (obs_id, rotor, anchor, *mirrors, y), strict=True):
            rows[name] = column
        self.deal("seen", rows)

    def ordered(self) -> Iterator[np.ndarray]:
        """Stretches of rows of ``row_kind``, once."""
        number, sizes = WaveNumbers(), np.zeros(0, np.int64)
        for name in self.files("seen"):
            rows = np.fromfile(f"{self.folder}/{name}", self.kind)
            rows = rows[np.argsort(rows["place"], kind="stable")]
            rows["wave"] = number(rows["rotor"], rows["anchor"])
            found = np.bincount(rows["wave"], minlength=len(sizes))
            found[: len(sizes)] += sizes
            sizes = found
            rows.tofile(f"{self.folder}/{name}")
        ends = np.cumsum(sizes)
        following = ends - sizes
        for name in self.files("seen"):
            rows = np.fromfile(f"{self.folder}/{name}", self.kind)
            os.truncate(f"{self.folder}/{name}", 0)
            rows = rows[np.argsort(rows["wave"], kind="stable")]
            waves, first, counts = np.unique(rows["wave"], return_index=True, return_counts=True)
            rows["place"] = np.arange(len(rows)) + np.repeat(following[waves] - first, counts)
            following[waves] += counts
            self.deal("placed", rows)
        for name in self.files("placed"):
            rows = np.fromfile(f"{self.folder}/{name}", self.kind)
            os.truncate(f"{self.folder}/{name}", 0)
            out = np.empty(len(rows), row_kind(self.mirrors))
            at = rows["place"] - rows["place"].min()
            for x in self.names:
                out[x][at] = rows[x]
            yield out


@functools.cache
def one_by_one(rank: int, low: float | None, high: float | None):
    """A loop over observations for a rank, with the arithmetic of ``step_pair`` in its order, so that its rows equal those of waves bit for bit."""
    each = lambda text, by=", ": by.join(text.replace("#", str(r)) for r in range(rank))
    clip = [*([f"    a = {low!r} if a < {low!r} else a"] if low is not None else []), *([f"    a = {high!r} if a > {high!r} else a"] if high is not None else [])]
    lines = ["def loop(i, j, y, U, V, Z, step, reg):", f"  {each('U#')}, = U; {each('V#')}, = V; total = 0.0", f"  for i, j, y, {each('z#')} in zip(i, j, y, *Z):"]
    lines += [f"    {each('u# = U#[i]; v# = V#[j]', '; ')}", f"    e = {each('u# * v# * z#', ' + ')} - y", "    total += e * e"]
    for r in range(rank):
        for a, own, other, i in (("U", "u", "v", "i"), ("V", "v", "u", "j")):
            lines += [f"    a = {own}{r} - step * (e * ({other}{r} * z{r}) + reg * {own}{r})", *clip, f"    {a}{r}[{i}] = a"]
    exec("\n".join([*lines, "  return total"]), found := {})
    return found["loop"]


def sweep_narrow(rotor: np.ndarray, anchor: np.ndarray, i: np.ndarray, j: np.ndarray, z: np.ndarray, y: np.ndarray, step: float, reg: float, constraint: Constraint | None) -> float:
    (own_i, i), (own_j, j) = (np.unique(x, return_inverse=True) for x in (i, j))
    u, v = ([column.tolist() for column in rows.T] for rows in (rotor[own_i], anchor[own_j]))
    loop = one_by_one(rotor.shape[1], *((None, None) if constraint is None else (constraint.low, constraint.high)))
    total = loop(i.tolist(), j.tolist(), y.tolist(), u, v, [column.tolist() for column in z.T], step, reg)
    rotor[own_i], anchor[own_j] = np.array(u).T, np.array(v).T
    return total


def sweep_block(rotor: np.ndarray, anchor: np.ndarray, mirrors: list[np.ndarray], block: Block | StoredBlock, step: float, reg: float, constraint: Constraint | None, cursor: int = 0, take: int | None = None, l1: float = 0.0, shares: tuple[np.ndarray, np.ndarray] | None = None) -> tuple[int, float]:
    """Updates rows in place over a block's observations in wave order, from ``cursor`` on and around, ``take`` at most.

    ``shares`` holds, for each rotor and anchor row, the part of the penalty that falls on one observation (None: all of it).
    Returns the number of updates and the sum of squared residuals met, which is not finite if the training diverged.
    """
    n = block.n
    if not n:
        return 0, 0.0
    take = n if take is None else min(take, n)
    done, total = 0, 0.0
    at = cursor % n
    while done < take:
        stop = min(n, at + take - done, at + STRETCH)
        i, j, numbers, y, waves = block.stretch(at, stop)
        z = np.ones((stop - at, rotor.shape[1]))
        for m, rows in zip(numbers, mirrors, strict=True):
            z *= rows[m]
        cuts = [*np.flatnonzero(np.r_[True, waves[1:] != waves[:-1]]).tolist(), stop - at]
        if stop - at < NARROW * (len(cuts) - 1) and not l1 and shares is None and (constraint is None or constraint.max_norm is None):
            total += sweep_narrow(rotor, anchor, i, j, z, y, step, reg, constraint)
        else:
            for a, b in zip(cuts[:-1], cuts[1:], strict=True):
                p, q = i[a:b], j[a:b]
                reg_u, reg_v = (reg, reg) if shares is None else (reg * shares[0][p][:, None], reg * shares[1][q][:, None])
                u, v, e = step_pair(rotor[p], anchor[q], z[a:b], y[a:b], step, reg_u, reg_v, l1)
                if constraint is not None:
                    u, v = constraint.project(u), constraint.project(v)
                rotor[p], anchor[q] = u, v
                total += float(e @ e)
        done += stop - at
        at = stop % n
    return done, total
