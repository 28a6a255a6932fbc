"""Array operations, each written as a comprehension."""

from tilecomp.linalg.basic import add, aligned, col_reduce, concat, densify, diag, divide, dot, eye, fill, filter_cells, frobenius, gather_rows, hadamard, is_sorted, map_cells, ones, outer, rand, rand_sparse, reshape, reverse, rotate, reduce_native, row_reduce, set_diag, shift, slice_, subtract, total, trace, transpose, zeros
from tilecomp.linalg.product import matmul, matvec, semiring_matmul, vecmat
from tilecomp.linalg.smooth import smooth
from tilecomp.linalg.solve import factorize, factorize_step, inverse, lu, lu_pivoted
from tilecomp.linalg.tensor import tensor_contract, tensor_mode_sum, tensor_slice

__all__ = [
    "add", "aligned", "col_reduce", "concat", "densify", "diag", "divide", "dot", "eye", "factorize", "factorize_step", "fill", "filter_cells", "frobenius", "gather_rows", "hadamard", "inverse", "is_sorted", "lu", "lu_pivoted", "map_cells", "matmul", "matvec", "ones", "outer",
    "rand", "rand_sparse", "reshape", "reverse", "rotate", "row_reduce", "semiring_matmul", "set_diag", "shift", "slice_", "smooth", "subtract", "tensor_contract", "tensor_mode_sum", "tensor_slice", "total", "trace", "transpose", "vecmat", "zeros",
]
