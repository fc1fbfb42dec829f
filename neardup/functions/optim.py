"""Limited-memory quasi-Newton minimiser for smooth functions."""

from __future__ import annotations

from collections.abc import Callable, Generator

import numpy as np

Found = tuple[float, np.ndarray]


def minimise(f: Callable[[np.ndarray], Found], x: np.ndarray, steps: int = 50, memory: int = 8, tol: float = 1e-5) -> np.ndarray:
    """``f`` gives value and gradient. Deterministic: no randomness, fixed order of sums."""
    return minimise_each(lambda asked: {k: f(p) for k, p in asked.items()}, [x], steps, memory, tol)[0]


def minimise_each(f: Callable[[dict[int, np.ndarray]], dict[int, Found]], starts: list[np.ndarray], steps: int = 50, memory: int = 8, tol: float = 1e-5) -> list[np.ndarray]:
    """Several functions in step, each as if alone: ``f`` gives value and gradient at one point of each that is not done."""
    searches, done = [search(x, steps, memory, tol) for x in starts], list(starts)
    asked = {k: next(s) for k, s in enumerate(searches)}
    while asked:
        found, ahead = f(asked), {}
        for k in asked:
            try:
                ahead[k] = searches[k].send(found[k])
            except StopIteration as end:
                done[k] = end.value
        asked = ahead
    return done


def search(x: np.ndarray, steps: int, memory: int, tol: float) -> Generator[np.ndarray, Found, np.ndarray]:
    """Yields points, is sent their value and gradient, and returns the best point."""
    value, grad = yield x
    moves: list[tuple[np.ndarray, np.ndarray, float]] = []
    for _ in range(steps):
        if np.abs(grad).max(initial=0) <= tol * max(1.0, np.abs(x).max(initial=0)):
            break
        q, kept = grad.copy(), []
        for s, y, r in reversed(moves):
            a = r * (s @ q)
            kept.append(a)
            q -= a * y
        if moves:
            s, y, r = moves[-1]
            q *= 1 / (r * (y @ y))
        else:
            q /= max(1.0, np.sqrt(grad @ grad))
        for (s, y, r), a in zip(moves, reversed(kept)):
            q += (a - r * (y @ q)) * s
        slope, t = -(grad @ q), 1.0
        if slope >= 0:
            q, slope, moves = grad.copy(), -(grad @ grad), []
        for _ in range(20):
            new, new_grad = yield x - t * q
            if new <= value + 1e-4 * t * slope:
                break
            t /= 2
        else:
            break
        s, y = -t * q, new_grad - grad
        if s @ y > 1e-12:
            moves = [*moves[-memory + 1 :], (s, y, 1 / (s @ y))]
        gain = value - new
        x, value, grad = x + s, new, new_grad
        if gain <= 1e-9 * max(1.0, abs(value)):
            break
    return x
