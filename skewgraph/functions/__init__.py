"""SQL functions and table functions of the library."""

from .register import register

__all__ = ["register"]
