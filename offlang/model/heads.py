"""Projection and classification heads, with their gradients."""

from __future__ import annotations

import numpy as np


def start(dim: int, hidden: int, out: int, classes: int, cls_input: str, rng) -> dict[str, np.ndarray]:
    into = out if cls_input == "projection" else dim
    return {"w1": rng.normal(0, 1 / np.sqrt(dim), (dim, hidden)), "b1": np.zeros(hidden), "w2": rng.normal(0, 1 / np.sqrt(hidden), (hidden, out)), "b2": np.zeros(out), "wc": rng.normal(0, 1 / np.sqrt(into), (into, classes)), "bc": np.zeros(classes)}


def project(p: dict, f: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    h = np.maximum(f @ p["w1"] + p["b1"], 0)
    return h @ p["w2"] + p["b2"], h


def project_back(p: dict, g: dict, f: np.ndarray, h: np.ndarray, dz: np.ndarray) -> np.ndarray:
    """Adds the head's gradients to ``g``; returns that of ``f``."""
    g["w2"] += h.T @ dz
    g["b2"] += dz.sum(0)
    dh = (dz @ p["w2"].T) * (h > 0)
    g["w1"] += f.T @ dh
    g["b1"] += dh.sum(0)
    return dh @ p["w1"].T


def classify(p: dict, x: np.ndarray) -> np.ndarray:
    return x @ p["wc"] + p["bc"]


def classify_back(p: dict, g: dict, x: np.ndarray, dl: np.ndarray) -> np.ndarray:
    g["wc"] += x.T @ dl
    g["bc"] += dl.sum(0)
    return dl @ p["wc"].T
