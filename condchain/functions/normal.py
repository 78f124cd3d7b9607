"""The normal distribution's functions as column arithmetic."""

from pyspark.sql import Column
from pyspark.sql import functions as F

#: Coefficients of two published rational approximations, of the normal
#: distribution function (absolute error below 7.5e-8) and of its inverse (relative error below 1.2e-9).
CDF_P = 0.2316419
CDF_B = (0.319381530, -0.356563782, 1.781477937, -1.821255978, 1.330274429)
PPF_A = (-39.69683028665376, 220.9460984245205, -275.9285104469687, 138.3577518672690, -30.66479806614716, 2.506628277459239)
PPF_B = (-54.47609879822406, 161.5858368580409, -155.6989798598866, 66.80131188771972, -13.28068155288572)
PPF_C = (-0.007784894002430293, -0.3223964580411365, -2.400758277161838, -2.549732539343734, 4.374664141464968, 2.938163982698783)
PPF_D = (0.007784695709041462, 0.3224671290700398, 2.445134137142996, 3.754408661907416)
PPF_EDGE = 0.02425


def _poly(coefficients, x):
    total = F.lit(0.0)
    for c in coefficients:
        total = total * x + F.lit(float(c))
    return total


def norm_cdf(x: Column) -> Column:
    z = F.abs(x)
    t = 1 / (1 + CDF_P * z)
    tail = F.exp(-z * z / 2) / F.sqrt(2 * F.pi()) * _poly([*reversed(CDF_B), 0], t)
    return F.when(x >= 0, 1 - tail).otherwise(tail)


def norm_ppf(p: Column) -> Column:
    low = F.sqrt(-2 * F.log(p))
    high = F.sqrt(-2 * F.log(1 - p))
    q = p - 0.5
    r = q * q
    tail = lambda s: _poly(PPF_C, s) / _poly([*PPF_D, 1], s)
    return F.when(p < PPF_EDGE, tail(low)).when(p > 1 - PPF_EDGE, -tail(high)).otherwise(_poly(PPF_A, r) * q / _poly([*PPF_B, 1], r))
