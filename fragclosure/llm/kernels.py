"""The steps of ``lm.Attention`` as one graph for onnxruntime, whose products and exponentials cost less than numpy's.

Nothing but single-threaded standard operations; without onnxruntime ``session`` gives None and numpy does the same steps.
The graph is written down here in its file format, as there is nothing else at hand to make one.
"""

from __future__ import annotations

FLOAT, INT64 = 1, 7


def _number(n: int) -> bytes:
    out = b""
    while n > 127:
        out, n = out + bytes([n & 127 | 128]), n >> 7
    return out + bytes([n])


def _field(key: int, value: int | str | bytes) -> bytes:
    if isinstance(value, int):
        return _number(key << 3) + _number(value % (1 << 64))
    raw = value.encode() if isinstance(value, str) else value
    return _number(key << 3 | 2) + _number(len(raw)) + raw


def _node(op: str, inputs: str, outputs: str, **attributes) -> bytes:
    body = b"".join(_field(1, "" if x == "-" else x) for x in inputs.split()) + b"".join(_field(2, x) for x in outputs.split()) + _field(4, op)
    for name, v in attributes.items():
        one = _field(3, v) + _field(20, 2) if isinstance(v, int) else _field(4, v) + _field(20, 3) if isinstance(v, str) else b"".join(_field(8, i) for i in v) + _field(20, 7)
        body += _field(5, _field(1, name) + one)
    return body


def _value(name: str, kind: int) -> bytes:
    return _field(1, name) + _field(2, _field(1, _field(1, kind)))


def _model(nodes: list[bytes], floats: str, integers: str, outputs: str) -> bytes:
    graph = b"".join(_field(1, n) for n in nodes) + _field(2, "attention")
    graph += b"".join(_field(11, _value(x, k)) for names, k in ((floats, FLOAT), (integers, INT64)) for x in names.split())
    graph += b"".join(_field(12, _value(x, FLOAT)) for x in outputs.split())
    return _field(1, 8) + _field(7, graph) + _field(8, _field(1, "") + _field(2, 17))


#: Rows of WIDTH numbers come filled up to LANES, as a product costs the same then. Lane WIDTH of ``x`` is 1, so it sums what ``x`` is multiplied by.
LANES = 16
#: from ids' rows (n, WINDOW, LANES) to what each place makes of the places up to it, and the sums of its weights in all lanes;
#: ``cross`` is query times key, ``pick`` takes a row's lane WIDTH to all lanes
HIDDEN = [
    _node("Neg", "thirty", "less30"), _node("MatMul", "x cross", "q"), _node("Transpose", "x", "xt", perm=[0, 2, 1]), _node("MatMul", "q xt", "far"),
    _node("Clip", "far less30 thirty", "near"), _node("Exp", "near", "all"), _node("Mul", "all mask", "s"), _node("MatMul", "s x", "sx"),
    _node("MatMul", "sx value", "top"), _node("MatMul", "sx pick", "sum"), _node("Div", "top sum", "made"), _node("Add", "x made", "both"), _node("Tanh", "both", "h3"),
    _node("Reshape", "h3 rows", "h"),
]
#: of rows of what places made after ids of one class, whose bias lies in ``out``: logits, and sums of their exponentials
CLASSES = [_node("Neg", "sixty", "less60"), _node("MatMul", "h out", "l1"), _node("Clip", "l1 less60 sixty", "l"), _node("Exp", "l", "e"), _node("MatMul", "e starts", "sums")]
#: gradients of the loss summed over rows, by all weights; ``taken`` is -1, ``less`` is -1 in lane WIDTH of all rows but that one
GRADIENTS = [
    *HIDDEN, _node("Neg", "sixty", "less60"), _node("Gemm", "h out b", "l1"), _node("Clip", "l1 less60 sixty", "l"), _node("Softmax", "l", "p", axis=-1), _node("ScatterND", "p want taken", "g", reduction="add"),
    _node("Gemm", "h g", "g_out", transA=1), _node("ScatterND", "bias0 group1 g", "g_bias", reduction="add"),
    _node("MatMul", "g out_t", "gh0"), _node("Mul", "h h", "hh"), _node("Mul", "gh0 hh", "gh1"), _node("Sub", "gh0 gh1", "gh"),
    _node("Reshape", "sum rows", "sum2"), _node("Reshape", "made rows", "made2"), _node("Reshape", "x rows", "x2"), _node("Reshape", "sx rows", "sx2"), _node("Shape", "x", "cube"),
    _node("Div", "gh sum2", "gt"), _node("Mul", "gt made2", "dot"), _node("MatMul", "dot less", "gz"), _node("Gemm", "gt value gz", "gsx", transB=1), _node("Reshape", "gsx cube", "gsx3"),
    _node("MatMul", "gsx3 xt", "gs0"), _node("Mul", "gs0 s", "gs"), _node("Transpose", "gs", "gst", perm=[0, 2, 1]), _node("Transpose", "s", "st", perm=[0, 2, 1]),
    _node("MatMul", "gs x", "gq"), _node("MatMul", "gst q", "gk"), _node("MatMul", "st gsx3", "gv"), _node("Reshape", "gq rows", "gq2"), _node("Add", "gk gv", "gx0"), _node("Reshape", "gx0 rows", "gx1"),
    _node("Gemm", "x2 gq2", "g_cross", transA=1), _node("Gemm", "sx2 gt", "g_value", transA=1), _node("Gemm", "gq2 cross gx1", "gx2", transB=1), _node("Add", "gx2 gh", "gx"),
    _node("ScatterND", "embed0 slot1 gx", "g_embed", reduction="add"), _node("Reshape", "gx cube", "gx3"), _node("ReduceSum", "gx3 first", "g_place", keepdims=0),
]
#: for weights that allow no logits beyond 60
UNCLIPPED = {CLASSES[0]: b"", CLASSES[1]: _node("MatMul", "h out", "l"), CLASSES[2]: b"", _node("Gemm", "h out b", "l1"): _node("Gemm", "h out b", "l")}


_sessions: dict = {}


def session(what: str, clipped: bool):
    """What runs GRADIENTS, or HIDDEN and CLASSES to score; None without onnxruntime. A process keeps those of one ``what``, as each holds memory."""
    if (what, clipped) not in _sessions:
        for key in [k for k in _sessions if k[0] != what]:
            del _sessions[key]
        _sessions[what, clipped] = _session(what, clipped)
    return _sessions[what, clipped]


def _session(what: str, clipped: bool):
    try:
        import onnxruntime as ort
    except ImportError:
        return None
    options = ort.SessionOptions()
    options.intra_op_num_threads = options.inter_op_num_threads = 1
    options.log_severity_level = 3
    made = lambda *graph: ort.InferenceSession(_model(*graph), options, providers=["CPUExecutionProvider"])
    kept = lambda nodes: nodes if clipped else [n for n in (UNCLIPPED.get(n, n) for n in nodes) if n]
    limit = " sixty" * clipped
    if what == "score":
        return made(HIDDEN, "x cross value pick mask thirty", "rows", "h"), made(kept(CLASSES), f"h out starts{limit}", "", "l sums")
    return made(kept(GRADIENTS), f"x cross value pick mask thirty out out_t b taken less embed0 bias0{limit}", "slot1 rows group1 want first", " ".join(f"g_{x}" for x in ("embed", "place", "cross", "value", "out", "bias")))
