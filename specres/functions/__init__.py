"""Column functions, in built-in expressions wherever those can say it."""

from specres.functions.columns import bit_length, dequantize, quant_error, quantize, residual_cost
from specres.functions.scaling import decimal_digits, scale_to_int, scaled, unscale

__all__ = ["bit_length", "decimal_digits", "dequantize", "quant_error", "quantize", "residual_cost", "scale_to_int", "scaled", "unscale"]
