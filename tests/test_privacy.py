"""Golden values and properties of calibration, accounting and the ledger."""

import math

import pytest

from dpcorpus.privacy import accountant as ac
from dpcorpus.privacy import calibration as ca
from dpcorpus.privacy import ledger


def test_published_vocabulary_parameters():
    g = ca.presence_bound(200, 1e-9, 256, "printed")
    assert g.epsilon == pytest.approx(0.5178, abs=1e-4) and g.threshold == pytest.approx(982.54, abs=0.01)
    assert g.tail == pytest.approx(1.18e-4, rel=0.01)  # the printed threshold lets too much through
    assert ca.presence_bound(200, 1e-9, 256).threshold == pytest.approx(1369.39, abs=0.01)


def test_general_theorem():
    k = math.sqrt(256)
    assert ca.general_bound(200, 1e-9, k, 1, 256, "printed").threshold == pytest.approx(996.29, abs=0.01)
    g = ca.general_bound(200, 1e-9, k, 1, 256)
    assert (g.epsilon, g.threshold) == (pytest.approx(0.5263, abs=1e-4), pytest.approx(1389.11, abs=0.01))
    assert g.tail <= 0.5e-9 * 1.001


def test_refusals():
    with pytest.raises(ValueError):
        ca.presence_bound(200, 1e-9, 256, "printed", strict=True)
    with pytest.raises(ValueError):
        ca.presence_bound(4, 1e-6, 256)
    with pytest.raises(ValueError):
        ca.presence_bound(200, 0.3, 256)
    with pytest.raises(ValueError):
        ca.threshold_for(1, 1e-6, 1, 256, "other")


def test_inverse_and_exact_calibration():
    assert ca.presence_bound(ca.sigma_for(0.5, 1e-9, 256, calibration="corollary"), 1e-9, 256).epsilon == pytest.approx(0.5)
    g = ca.general_bound(200, 1e-9, 16, 1, 256)
    assert ca.exact_epsilon(200, 1e-9, g.threshold, 256) <= g.epsilon
    assert ca.exact_split(200, g.epsilon, g.threshold, 256) <= 1e-9
    assert math.isinf(ca.exact_epsilon(200, 1e-9, 982.5, 256))


@pytest.mark.parametrize("p", [1e-14, 1e-6, 0.3, 0.9])
def test_quantile_inverts_tail(p):
    assert ca.normal_tail(ca.tail_quantile(p)) == pytest.approx(p, rel=1e-9)


def test_accountant_goldens():
    assert ac.rdp_epsilon(60_000, 256, 1.1, 14_063, 1e-5) == pytest.approx(3.009, abs=2e-3)
    assert ac.rdp_epsilon(60_000, 256, 1.1, 14_063, 1e-5, "tight") == pytest.approx(2.597, abs=2e-3)
    at = lambda s, b, u, c="classic": ac.rdp_epsilon(83_000_000, b, s, u, 1e-8, c)
    assert at(2.72, 131_072, 31_250) == pytest.approx(0.6547, abs=1e-3)
    assert at(2.72, 131_072, 31_250, "tight") == pytest.approx(0.5610, abs=1e-3)
    assert at(2.72, 131_072, 1_000_000) == pytest.approx(3.83, abs=0.01)
    assert at(2.72, 262_144, 31_250) == pytest.approx(1.32, abs=0.01)
    for s, e in {0.5: 22.6, 0.75: 5.01, 1: 2.55, 1.5: 1.31, 2: 0.92, 4: 0.46}.items():
        assert at(s, 131_072, 31_250) == pytest.approx(e, rel=0.01)
    for b, e in {8_192: 2.65, 32_768: 0.73, 65_536: 0.52, 262_144: 0.91}.items():
        assert at(ac.sqrt_batch_sigma(2.72, b, 131_072), b, 31_250) == pytest.approx(e, rel=0.02)


def test_accountant_directions():
    base = ac.rdp_epsilon(10**6, 1000, 1.5, 1000, 1e-7)
    assert ac.rdp_epsilon(10**6, 1000, 2.0, 1000, 1e-7) < base < ac.rdp_epsilon(10**6, 1000, 1.5, 2000, 1e-7)
    assert base < ac.rdp_epsilon(10**6, 2000, 1.5, 1000, 1e-7)
    assert ac.renyi(1.0, 2.0, 5) == pytest.approx(5 / 8)


def test_sharded_noise_and_inverses():
    assert ac.effective_sigma(0.03, 256, 32) == pytest.approx(2.7153, abs=1e-4)
    c = ac.compare_sharding(83_000_000, 131_072, 0.5, 16, 1, 100, 1e-8)
    assert c["effective"] < c["ignoring_shards"]
    assert ac.sigma_for(2.8, 83_000_000, 131_072, 31_250, 1e-8) == pytest.approx(0.957, abs=0.01)
    n = ac.steps_for(0.6, 83_000_000, 131_072, 2.72, 1e-8)
    assert ac.rdp_epsilon(83_000_000, 131_072, 2.72, n, 1e-8) <= 0.6 < ac.rdp_epsilon(83_000_000, 131_072, 2.72, n + 50, 1e-8)
    assert ac.check_delta(83_000_000, 1e-8) and not ac.check_delta(83_000_000, 1e-7)


def test_ledger(spark, tmp_path):
    path = str(tmp_path / "ledger")
    ledger.charge(spark, path, "v", "vocabulary", 0.517, 1e-9)
    ledger.charge(spark, path, "t", "training", 0.6, 1e-8)
    for lang in ("en", "fr"):
        ledger.charge(spark, path, f"l-{lang}", "by_language", 0.2, 1e-9, parallel_group="lang")
    t = ledger.total(spark.read.parquet(path)).first()
    assert t["epsilon"] == pytest.approx(1.317) and t["delta"] == pytest.approx(1.2e-8) and t["n_charges"] == 3
    assert ledger.report(spark.read.parquet(path)).count() == 4
    assert ledger.for_group(0.1, 0, 3)[0] == pytest.approx(0.3)


@pytest.mark.parametrize("q,sigma", [(0.01, 1.1), (0.1, 2.0), (0.3, 0.8)])
def test_orders_between_integers_against_integration(q, sigma):
    """The moment of the density ratio by plain numeric integration, at any order."""
    import numpy as np

    z = np.linspace(-60 * sigma, 60 * sigma + 60, 2_000_001)
    ratio = np.logaddexp(math.log(1 - q), math.log(q) + (2 * z - 1) / (2 * sigma**2))
    for order in (1.3, 2.5, 5.7, 12.1, 3, 8):
        logs = order * ratio - z**2 / (2 * sigma**2)
        want = (math.log(float(np.exp(logs - logs.max()).sum() * (z[1] - z[0]))) + logs.max() - math.log(sigma * math.sqrt(2 * math.pi))) / (order - 1)
        assert ac.renyi(q, sigma, order) == pytest.approx(want, rel=1e-4, abs=1e-9)


def test_finer_orders_lower_epsilon():
    case = (60_000, 256, 1.1, 14_063, 1e-5)
    coarse, fine = ac.rdp_epsilon(*case), ac.rdp_epsilon(*case, orders=ac.FINE_ORDERS)
    assert coarse - 0.05 < fine <= coarse + 1e-12
