"""The settings that registered queries and their SQL share."""

from gramlens.functions.mappings import IDENTITY, Mapping

STRIDE, DEV_MIN_BYTES, MIN_STRINGS, MAX_STRINGS = 30, 200_000, 5, 1000
TRAIN_BYTES, BAYES_BYTES = 2_500_000, 1_000_000
#: Full strings, and short ones that leave errors to improve on.
WIDE, SHORT = (65, 25), (20, 8)
GAMMA, LOGLIKE, INVERSE = Mapping("gamma", 0.27), Mapping("loglike", 4.5), Mapping("inverse_loglike", 1.0)
#: The published steps: 0.1 for the exponent, 1 for the decade; nearer to a minimum, 0.01 and 0.1.
GAMMAS = [IDENTITY, *[Mapping("gamma", k / 10) for k in range(1, 31)]]
TAUS = [IDENTITY, *[Mapping("loglike", float(t)) for t in range(-2, 11)]]
FINE = {"gamma": 0.01, "loglike": 0.1}
INVERSES = [IDENTITY, *[Mapping("inverse_loglike", t) for t in (0.0, 1.0, 2.0, 3.0, 4.0, 6.0)]]
OPEN_SOURCES = tuple(f"src{i}" for i in range(10))
