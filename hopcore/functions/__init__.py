"""Column functions of the methods, for use outside them."""
from ..operators.hindex import array_expr, udaf
from ..plans.workloads import key_of

__all__ = ["array_expr", "udaf", "key_of"]
