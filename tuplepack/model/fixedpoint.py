"""The decoder in integers: its output is the same on every machine, whatever the batch or the order of sums.

Weights and codes are integers; products are summed in float64 below 2^53, where every partial sum is
exact; layers end in a floor shift. Encoding and decoding run this very code, so stored failures fit.
"""

from __future__ import annotations

import gzip
import json
import math
from dataclasses import dataclass

import numpy as np

from tuplepack.model.net import Mixture, NetSpec

WEIGHT_BITS = 12
ACT_BITS = 10
OUT_BITS = 20
CLIP = float(1 << 20)


def digits_of(n_bytes: int) -> int:
    """Decimals that a code of so many bytes can keep."""
    return int(n_bytes * 8 * math.log10(2))


@dataclass
class FixedModel:
    """``experts``: for each a list of integer matrices, weight then bias, in decoder order."""

    spec: NetSpec
    digits: int
    experts: list[list[np.ndarray]]
    bits: int = WEIGHT_BITS
    mixture: Mixture | None = None  # encoders and gate; not stored

    @property
    def in_shift(self) -> int:
        return math.ceil(self.digits * math.log2(10))

    def _layers(self, e: int):
        spec, p = self.spec, self.experts[e]
        n = len(spec.hidden)
        pairs = [(p[2 * i], p[2 * i + 1]) for i in range(len(p) // 2)]
        return pairs[:n], pairs[n], pairs[n + 1 :]

    def forward(self, codes: np.ndarray, e: int, heads: set[int] | None = None) -> tuple[dict[int, np.ndarray], dict[int, np.ndarray]]:
        """Integer outputs of the wanted columns: ({column: number or binary output}, {column: logits})."""
        spec = self.spec
        hidden, single, cat = self._layers(e)
        h = codes.astype(np.float64)
        for i, (w, b) in enumerate(hidden):
            shift = self.bits + self.in_shift - ACT_BITS if i == 0 else self.bits
            h = np.minimum(np.floor(np.maximum(h @ w + b, 0) / 2.0**shift), CLIP)
        first = not hidden
        scale = self.bits + (self.in_shift if first else ACT_BITS)
        ones = {}
        wanted = [i for i, j in enumerate(spec.singles) if heads is None or j in heads]
        if wanted:
            out = h @ single[0][:, wanted] + single[1][wanted]
            for k, i in enumerate(wanted):
                j = spec.singles[i]
                if spec.cards[j] == 0:
                    ones[j] = np.clip(np.floor(out[:, k] * 2.0 ** (OUT_BITS - scale)), 0, 1 << OUT_BITS).astype(np.int64)
                else:
                    ones[j] = (out[:, k] >= 0).astype(np.int64)
        logits = {}
        cats = spec.categories
        if cats and not spec.shared:
            for (w, b), j in zip(cat, cats):
                if heads is None or j in heads:
                    logits[j] = h @ w + b
        elif cats:
            shift = scale - ACT_BITS
            act = np.minimum(np.floor(np.maximum(h @ cat[0][0] + cat[0][1], 0) / 2.0**shift), CLIP)
            unit = float(1 << ACT_BITS)
            for i, j in enumerate(cats):
                if heads is None or j in heads:
                    if spec.shared == "onehot":
                        mark = np.zeros((len(act), len(cats)))
                        mark[:, i] = unit
                        feed = np.concatenate((act, mark), 1)
                    else:
                        body = act
                        if spec.shared == "masked":
                            body = np.zeros_like(act)
                            body[:, i] = act[:, i]
                        feed = np.concatenate((body, np.full((len(act), 1), math.floor(unit * (i + 1) / len(cats)))), 1)
                    logits[j] = (feed @ cat[1][0] + cat[1][1])[:, : spec.cards[j]]
        return ones, logits

    def weights(self) -> int:
        return sum(p.size for e in self.experts for p in e)

    def to_bytes(self) -> bytes:
        """Gzipped integers behind a JSON header; equal models give equal bytes."""
        spec = {"cards": self.spec.cards, "code_width": self.spec.code_width, "n_experts": self.spec.n_experts, "hidden": self.spec.hidden, "shared": self.spec.shared}
        parts, shapes = [], []
        for e in self.experts:
            for p in e:
                small = np.abs(p).max(initial=0) < 2**15
                shapes.append([list(p.shape), "<i2" if small else "<i8"])
                parts.append(p.astype("<i2" if small else "<i8").tobytes())
        head = json.dumps({"spec": spec, "digits": self.digits, "bits": self.bits, "shapes": shapes, "per": len(self.experts[0]) if self.experts else 0}).encode()
        return gzip.compress(len(head).to_bytes(4, "little") + head + b"".join(parts), 9, mtime=0)

    @staticmethod
    def from_bytes(blob: bytes) -> FixedModel:
        raw = gzip.decompress(blob)
        n = int.from_bytes(raw[:4], "little")
        head = json.loads(raw[4 : 4 + n])
        at, arrays = 4 + n, []
        for shape, kind in head["shapes"]:
            count = int(np.prod(shape))
            arrays.append(np.frombuffer(raw, kind, count, at).reshape(shape).astype(np.float64))
            at += count * np.dtype(kind).itemsize
        s = head["spec"]
        spec = NetSpec(tuple(s["cards"]), s["code_width"], s["n_experts"], tuple(s["hidden"]), s["shared"])
        per = head["per"]
        return FixedModel(spec, head["digits"], [arrays[i : i + per] for i in range(0, len(arrays), per)] if per else [], head["bits"])


def freeze(net: Mixture, digits: int, bits: int = WEIGHT_BITS) -> FixedModel:
    """Integer decoder of a trained mixture. Fewer ``bits`` make the stored decoder smaller."""
    spec = net.spec
    out = FixedModel(spec, digits, [], bits, net)
    for e in net.experts:
        ints = []
        pairs = [*e.dec, e.single, *e.cat]
        n = len(spec.hidden)
        for i, (w, b) in enumerate(pairs):
            # what reads the codes themselves: the first layer, or without hidden layers every head layer that is no second one
            from_codes = i == 0 if n else i < (2 if spec.shared else len(pairs))
            if from_codes:
                ints += [np.round(w * 2.0 ** (bits + out.in_shift) / 10.0**digits), np.round(b * 2.0 ** (bits + out.in_shift))]
            else:
                ints += [np.round(w * 2.0**bits), np.round(b * 2.0 ** (bits + ACT_BITS))]
        largest = max(float((np.abs(w).sum(0) * max(CLIP, 10.0**digits) + np.abs(b)).max(initial=0)) for w, b in zip(ints[::2], ints[1::2]))
        if largest >= 2.0**53:
            raise OverflowError("weights too large for exact sums")
        out.experts.append(ints)
    return out


def number_of(out20: np.ndarray, nodes: int) -> np.ndarray:
    """Code of a number from its output of OUT_BITS bits."""
    return (out20 * (nodes - 1) + (1 << (OUT_BITS - 1))) >> OUT_BITS
