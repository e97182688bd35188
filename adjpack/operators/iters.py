"""Iterators over increasing integers that can skip: plain ones, runs of consecutive numbers, masked and merged ones."""

from __future__ import annotations

from itertools import islice


def expand_mask(ref: list[int], runs: list[int]) -> list[int]:
    """The successors of ref that runs (true lengths; the last one implied) keep."""
    out, at = [], 0
    for k, n in enumerate(runs):
        if k % 2 == 0:
            out += ref[at : at + n]
        at += n
    if len(runs) % 2 == 0:
        out += ref[at:]
    return out


class Skipping:
    """An iterator with skip(n): passes over n values, or as many as there are; gives their number."""

    def __iter__(self):
        return self

    def take(self, k: int) -> list[int]:
        return list(islice(self, k))

    def skip(self, n: int) -> int:
        done = 0
        while done < n and next(self, None) is not None:
            done += 1
        return done


class Plain(Skipping):
    def __init__(self, values):
        self.values = iter(values)

    def __next__(self):
        return next(self.values)


class IntervalRun(Skipping):
    """start, start + 1, ...: n of them; skips in one step."""

    def __init__(self, start: int, n: int):
        self.at, self.end = start, start + n

    def __next__(self):
        if self.at >= self.end:
            raise StopIteration
        self.at += 1
        return self.at - 1

    def skip(self, n: int) -> int:
        n = min(n, self.end - self.at)
        self.at += n
        return n


class Chained(Skipping):
    """One after the other."""

    def __init__(self, parts):
        self.parts = list(parts)[::-1]

    def __next__(self):
        while self.parts:
            if (v := next(self.parts[-1], None)) is not None:
                return v
            self.parts.pop()
        raise StopIteration

    def skip(self, n: int) -> int:
        done = 0
        while self.parts and done < n:
            done += self.parts[-1].skip(n - done)
            if done < n:
                self.parts.pop()
        return done


def chain_spans(spans) -> Chained:
    return Chained(IntervalRun(a, n) for a, n in spans)


class Masked(Skipping):
    """What runs keep of another iterator: of run 0 all, of run 1 none, and so on; after the last run the rest belongs to one more."""

    def __init__(self, inner: Skipping, runs: list[int]):
        self.inner, self.runs, self.k = inner, runs, 0
        self.left = runs[0] if runs else -1  # -1: without end
        if self.left == 0:
            self._next_run()

    def _next_run(self) -> None:
        """On to the next run that keeps something; k counts runs."""
        while True:
            self.k += 1
            if self.k >= len(self.runs):
                self.left = -1 if self.k % 2 == 0 else -2  # -2: nothing more
                return
            if self.k % 2 == 0:
                self.left = self.runs[self.k]
                if self.left:
                    return
            else:
                self.inner.skip(self.runs[self.k])

    def __next__(self):
        if self.left == 0:
            self._next_run()
        if self.left == -2:
            raise StopIteration
        if self.left > 0:
            self.left -= 1
        return next(self.inner)

    def skip(self, n: int) -> int:
        done = 0
        while done < n:
            if self.left == 0:
                self._next_run()
            if self.left == -2:
                break
            k = n - done if self.left == -1 else min(n - done, self.left)
            got = self.inner.skip(k)
            done += got
            if self.left > 0:
                self.left -= got
            if got < k:
                break
        return done


class Merged(Skipping):
    """Two increasing iterators without common values, merged."""

    def __init__(self, a: Skipping, b: Skipping):
        self.a, self.b, self.x, self.y, self.begun = a, b, None, None, False

    def __next__(self):
        if not self.begun:
            self.x, self.y, self.begun = next(self.a, None), next(self.b, None), True
        if self.x is None and self.y is None:
            raise StopIteration
        if self.y is None or (self.x is not None and self.x < self.y):
            v, self.x = self.x, next(self.a, None)
        else:
            v, self.y = self.y, next(self.b, None)
        return v
