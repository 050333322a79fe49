"""The optimum of a task, by full-batch descent over the data in place."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame


def full_gradient(samples: DataFrame, model: np.ndarray, lam: float) -> tuple[float, np.ndarray]:
    """Loss and gradient over all rows; each task sends one matrix."""
    cell, (k, d) = samples.sparkSession.sparkContext.broadcast(model), model.shape

    def run(batches):
        total, n, grad = 0.0, 0, np.zeros((k, d))
        for b in batches:
            if not b.num_rows:
                continue
            x = b.column("features").flatten().to_numpy(zero_copy_only=False).astype(float).reshape(b.num_rows, -1)
            y = b.column("label").to_numpy()
            z = x @ cell.value.T
            z -= z.max(axis=1, keepdims=True)
            s = np.log(np.exp(z).sum(axis=1))
            total += float((s - z[np.arange(len(y)), y]).sum())
            p = np.exp(z - s[:, None])
            p[np.arange(len(y)), y] -= 1
            grad += p.T @ x
            n += len(y)
        yield pa.RecordBatch.from_arrays([pa.array([n], pa.int64()), pa.array([total], pa.float64()), pa.array([grad.ravel().tolist()], pa.list_(pa.float64()))], ["n", "loss", "grad"])

    rows = samples.select("features", "label").mapInArrow(run, "n long, loss double, grad array<double>").collect()  # a row per task
    n = sum(r["n"] for r in rows)
    grad = sum(np.array(r["grad"]) for r in rows).reshape(k, d) / n + lam * model
    return sum(r["loss"] for r in rows) / n + lam / 2 * float((model**2).sum()), grad


def optimum(samples: DataFrame, classes: int, width: int, lam: float, tol: float = 1e-6, most: int = 200) -> tuple[np.ndarray, float, float]:
    """Model, loss and gradient norm at the optimum: limited-memory quasi-Newton with backtracking."""
    w = np.zeros((classes, width))
    loss, grad = full_gradient(samples, w, lam)
    history: list[tuple[np.ndarray, np.ndarray]] = []
    for _ in range(most):
        if np.linalg.norm(grad) < tol:
            break
        q, alphas = grad.ravel().copy(), []
        for s, y in reversed(history):
            a = (s @ q) / (y @ s)
            alphas.append(a)
            q -= a * y
        if history:
            s, y = history[-1]
            q *= (s @ y) / (y @ y)
        for (s, y), a in zip(history, reversed(alphas), strict=True):
            q += (a - (y @ q) / (y @ s)) * s
        step, size = -q.reshape(w.shape), 1.0 if history else 1 / max(1.0, float(np.linalg.norm(grad)))
        while True:
            nxt = w + size * step
            new_loss, new_grad = full_gradient(samples, nxt, lam)
            if new_loss <= loss + 1e-4 * size * float((grad * step).sum()) or size < 1e-8:
                break
            size /= 2
        pair = (nxt - w).ravel(), (new_grad - grad).ravel()
        if pair[0] @ pair[1] > 1e-12:
            history = [*history[-9:], pair]
        w, loss, grad = nxt, new_loss, new_grad
    return w, loss, float(np.linalg.norm(grad))
