"""User functions and the library's own."""

from .registry import Algebraic, AlgebraicColumns, UserFn, add, external_fn, fn, get, linked

__all__ = ["Algebraic", "AlgebraicColumns", "UserFn", "add", "external_fn", "fn", "get", "linked"]
