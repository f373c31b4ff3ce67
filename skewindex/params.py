"""Parameters of structures, devices and queries. Defaults are the fixed sample values of the model."""

from __future__ import annotations

from dataclasses import asdict, dataclass, replace


@dataclass(frozen=True)
class Params:
    pointer: int = 4  # bytes of a document pointer
    bits: int = 8  # bits of a byte
    page: int = 1024  # bytes of a page
    word: int = 8  # bytes of a dictionary word
    record: int = 6  # pointers of a chained postings record
    fill_static: float = 1.0  # space utilisation of the dictionary
    fill_dynamic: float = 0.8
    levels: int = 2  # dictionary levels read per probe
    q: float = 0.33  # probability that a query term is frequent
    c: int = 4  # terms of a query
    t_rand: float = 30.0  # ms of a random access
    t_seq: float = 3.0  # ms of a sequential access
    t_new: float = 0.0  # ms of registering a new term, equal for all methods
    ceil_slices: bool = False  # count whole pages of bit slices and matrix scans
    adjacent: float = 0.0  # probability that successive records of a chain share a page

    def with_(self, **changes) -> Params:
        return replace(self, **changes)

    def literals(self) -> dict:
        return {k: int(v) if isinstance(v, bool) else v for k, v in asdict(self).items()}


MAGNETIC = Params()
OPTICAL = Params(page=16384, levels=1, t_rand=200.0, t_seq=200.0, ceil_slices=True)
# The two below are assumptions of this library, not published values.
SSD = Params(page=4096, t_rand=0.1, t_seq=0.02)
OBJECT_STORE = Params(page=8 * 1024 * 1024, levels=1, t_rand=30.0, t_seq=80.0)
DEVICES = {"magnetic": MAGNETIC, "optical": OPTICAL, "ssd": SSD, "object_store": OBJECT_STORE}


def tree_geometry(terms: int, p: Params) -> dict:
    """Fan-out, height and levels below a pinned root of the dictionary tree."""
    fanout = p.page // (p.word + 1 + p.pointer)
    height, reach = 1, fanout
    while reach < terms:
        height, reach = height + 1, reach * fanout
    return {"fanout": fanout, "height": height, "levels": max(height - 1, 1)}
