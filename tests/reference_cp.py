"""Dense numpy truth: MTTKRP by einsum and ALS by the same rules."""

import numpy as np

LETTERS = "ijklm"


def mttkrp(x, factors, mode):
    n = x.ndim
    args = [f"{LETTERS[m]}r" for m in range(n) if m != mode]
    return np.einsum(f"{LETTERS[:n]},{','.join(args)}->{LETTERS[mode]}r", x, *[factors[m] for m in range(n) if m != mode], optimize=True)


def modular(mode, size, rank):
    idx = np.arange(size)[:, None]
    r = np.arange(rank)[None]
    return ((idx * (2 * r + 3) + 7 * (mode + 1)) % 11 + 1).astype(float)


def als(x, rank, sweeps):
    factors = [modular(m, s, rank) for m, s in enumerate(x.shape)]
    history, norm2 = [], (x * x).sum()
    for _ in range(sweeps):
        for m in range(x.ndim):
            v = np.ones((rank, rank))
            for k, f in enumerate(factors):
                if k != m:
                    v *= f.T @ f
            mt = mttkrp(x, factors, m)
            a = mt @ np.linalg.pinv(v)
            lam = np.sqrt((a * a).sum(0))
            inner = (mt * a).sum()
            factors[m] = a / np.where(lam > 0, lam, 1)
        g = np.ones((rank, rank))
        for f in factors:
            g *= f.T @ f
        history.append((lam, 1 - np.sqrt(max(norm2 - 2 * inner + lam @ g @ lam, 0)) / np.sqrt(norm2)))
    return factors, history
