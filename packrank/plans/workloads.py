"""Queries and workloads; draws come from MD5, so any engine draws the same."""

from __future__ import annotations

import hashlib

from ..model import Query
from ..operators.bounds import Lists

Q1 = Query(1, 5, {"customer": ("w:red", "w:blue"), "supplier": ("w:bolt",)})
Q2 = Query(2, 5, {"customer": ("b:Brand#1",), "part": ("b:Brand#2",)})
Q3 = Query(3, 10, {"customer": ("w:old",), "supplier": ("w:gear", "w:hot"), "part": ("w:rod",)})
Q4 = Query(4, 5, {"customer": ("b:Brand#1",), "supplier": ("f:A",)})
Q5 = Query(5, 5, {"customer": ("w:absent",), "supplier": ("w:bolt",)})
Q6 = Query(6, 5000, {"customer": ("b:Brand#3",), "supplier": ("b:Brand#4",)})
Q15 = Query(15, 5, {"customer": ("w:red",), "nation": ("w:blue",), "supplier": ("w:bolt",)})

#: Words and brands of the orders corpus that lie in 5 to 50 % of its documents.
WORDS = tuple(f"w:{x}" for x in "red blue green small large hot cold old new bolt gear widget ring rod plate pipe".split())
BRANDS = tuple(f"b:Brand#{i}" for i in range(1, 26))


def _draw(n: int, *parts) -> int:
    return int(hashlib.md5(":".join(map(str, parts)).encode()).hexdigest()[:12], 16) % n


def make_workload(types: tuple[str, ...], n: int = 50, keywords: tuple[int, int] = (1, 3), k: tuple[int, int] = (1, 10), seed: int = 11, terms: tuple[str, ...] = BRANDS, first_id: int = 100) -> list[Query]:
    out = []
    for i in range(n):
        words = {}
        for t in types:
            m = keywords[0] + _draw(keywords[1] - keywords[0] + 1, seed, i, t, "n")
            words[t] = tuple(dict.fromkeys(terms[_draw(len(terms), seed, i, t, j)] for j in range(m)))
        out.append(Query(first_id + i, k[0] + _draw(k[1] - k[0] + 1, seed, i, "k"), words))
    return out


def choose(lists: Lists, queries: list[Query], few: int = 10_000_000) -> str:
    """Plan by size: full evaluation reads all postings once, early stopping pays some rounds. Below ``few`` postings in all, one pass is cheaper."""
    return "exact" if sum(lists.total(q) for q in queries) < few else "joint"
