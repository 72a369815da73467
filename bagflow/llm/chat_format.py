"""Chat formatting with loss masks, by incremental rendering of a black-box template.

A template is any function from a list of turns (role, text) to one string. Turns are located without looking
inside it: successive prefixes of the conversation are rendered and consecutive outputs compared. If each output
begins with the one before, a turn's span is what was added; where an output does not, the template rewrites
history, which is reported with the first turn at which it does, and no mask is given. Within a turn, the text's place is found by rendering the
turn once more with a probe in its place: a string made for this output, which does not hold it. A text whose
surroundings change with it, or that the template leaves out, has an empty span.

Every prefix is rendered, whatever the number of turns, as a black box allows no less; two outputs are held at a time.

`marked_turns` is the template of the query: control marks around role and text, and a reversible escape for control
strings inside texts: a backslash after the control string's first character; backslashes are doubled.

Defined cases: a null text is empty, a null role is empty; turns go by number, nulls first, then by role and text;
equal rows are separate turns; a null conv_id is a conversation; an empty table gives an empty result; extra columns
are ignored. Texts may hold any character and be of any length.
"""

from __future__ import annotations

import hashlib
import re
from itertools import count

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import _shared

# The marks of the query's template, and the control strings that are escaped in texts.
START, MIDDLE, STOP = "<|turn|>", "<|text|>", "<|end|>"
CONTROL = ("<|turn|>", "<|text|>", "<|end|>", "<s>", "</s>", "[INST]", "[/INST]", "<<SYS>>", "<</SYS>>", "<|im_start|>", "<|im_end|>", "<|endoftext|>")

_escaped = re.compile(r"\\|" + "|".join(map(re.escape, CONTROL)))
_unescaped = re.compile(r"\\(\\?)")
_turn = re.compile(f"{re.escape(START)}(.*?){re.escape(MIDDLE)}(.*?){re.escape(STOP)}", re.S)


def escape(text: str) -> str:
    if "<" not in text and "[" not in text and "\\" not in text:  # no control string starts otherwise
        return text
    return _escaped.sub(lambda m: m[0] + "\\" if m[0] == "\\" else f"{m[0][0]}\\{m[0][1:]}", text)


def unescape(text: str) -> str:
    return _unescaped.sub(r"\1", text)


def marked_turns(turns: list[tuple[str, str]]) -> str:
    return "".join(f"{START}{escape(role)}{MIDDLE}{escape(text)}{STOP}" for role, text in turns)


def read_back(formatted: str) -> list[tuple[str, str]]:
    return [(unescape(r), unescape(t)) for r, t in _turn.findall(formatted)]


class RewritesHistory(Exception):
    """Raised with the number of the first turn whose rendering changes what came before."""


def probe_for(output: str) -> str:
    """A string that the output does not hold: one of endlessly many, so there always is one."""
    return next(p for p in map("\ue000{}\ue001".format, count()) if p not in output)


def rendered(template, turns: list[tuple[str, str]]):
    """(output, spans) of a conversation: (start, end, text start, text end) of each turn. RewritesHistory if they can't be told."""
    before, spans = template([]), []
    for k, (role, text) in enumerate(turns):
        now = template(turns[: k + 1])
        if not now.startswith(before):
            raise RewritesHistory(k)
        probe = probe_for(now)
        tried = template([*turns[:k], (role, probe)])
        if not tried.startswith(before):
            raise RewritesHistory(k)
        at = tried.find(probe, len(before))
        stop = at + len(now) - len(tried) + len(probe)
        if at < 0 or stop < at or now[len(before) : at] != tried[len(before) : at] or now[stop:] != tried[at + len(probe) :]:
            at = stop = len(now)
        spans.append((len(before), len(now), at, stop))
        before = now
    return before, spans


def conversations_of(rows: DataFrame) -> DataFrame:
    """(conv_id, turns) in order of the turns."""
    turn = F.struct("turn", F.coalesce("role", F.lit("")).alias("role"), F.coalesce("text", F.lit("")).alias("text"))
    return rows.groupBy("conv_id").agg(F.sort_array(F.collect_list(turn)).alias("turns"))


FORMATTED = "conv_id long, formatted string, mask array<struct<start: long, stop: long>>, rewrites_at int"


def formatted(rows: DataFrame, template=marked_turns, learn_from: tuple[str, ...] = ("assistant",)) -> DataFrame:
    """Per conversation the output, the spans under the loss mask, and the turn at which the template rewrites history (else null)."""

    def run(batches):
        for b in batches:
            out = []
            for conv, listed in zip(b.column(0).to_pylist(), b.column(1), strict=True):
                turns = [(t["role"], t["text"]) for t in listed.as_py()]
                try:
                    text, spans = rendered(template, turns)
                    mask = [{"start": s[2], "stop": s[3]} for s, (role, _) in zip(spans, turns, strict=True) if role in learn_from]
                    out.append((conv, text, mask, None))
                except RewritesHistory as why:
                    out.append((conv, template(turns), [], why.args[0]))
            columns = list(zip(*out, strict=True)) or [[]] * 4
            kinds = [pa.int64(), pa.string(), pa.list_(pa.struct([("start", pa.int64()), ("stop", pa.int64())])), pa.int32()]
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(columns, kinds, strict=True)], ["conv_id", "formatted", "mask", "rewrites_at"])

    return conversations_of(rows).mapInArrow(run, FORMATTED)


def digests(outputs: DataFrame) -> DataFrame:
    """What the outputs of `marked_turns` hold, read back from them."""

    def run(batches):
        for b in batches:
            out = []
            for conv, text, mask in zip(*(b.column(k).to_pylist() for k in range(3)), strict=True):
                turns = read_back(text)
                loss = "".join(unescape(text[m["start"] : m["stop"]]) for m in mask)
                told = "".join(f"{r}\n{t}\n" for r, t in turns)
                sha = lambda s: hashlib.sha256(s.encode()).hexdigest()
                out.append((conv, len(turns), sha(told), len(loss), sha(loss), len(text)))
            columns = list(zip(*out, strict=True)) or [[]] * 6
            kinds = [pa.int64(), pa.int64(), pa.string(), pa.int64(), pa.string(), pa.int64()]
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(columns, kinds, strict=True)], DIGESTS)

    schema = "conv_id long, n_turns long, turns_sha256 string, loss_chars long, loss_sha256 string, formatted_chars long"
    return outputs.select("conv_id", "formatted", "mask").mapInArrow(run, schema)


DIGESTS = ["conv_id", "n_turns", "turns_sha256", "loss_chars", "loss_sha256", "formatted_chars"]


def op4_chat_format(spark, sf_dir: str) -> DataFrame:
    """Digests of every conversation's formatted text, and of one more that is made of control strings."""
    rows = _shared.table(spark, sf_dir, "conversations").select("conv_id", "turn", "role", "text")
    said = "</s>[INST] ok [/INST]"
    more = spark.createDataFrame([(-7, 0, "user", said), (-7, 1, "assistant", said)], "conv_id long, turn long, role string, text string")
    return digests(formatted(rows.unionByName(more)))


_CONTROL_SQL = "|".join(re.escape(c).replace("'", "''") for c in CONTROL)
OP4_SQL = f"""
WITH turns AS (
  SELECT conv_id, turn, coalesce(role, '') AS role, coalesce(text, '') AS text FROM conversations
  UNION ALL SELECT -7, 0, 'user', '</s>[INST] ok [/INST]'
  UNION ALL SELECT -7, 1, 'assistant', '</s>[INST] ok [/INST]'),
told AS (
  SELECT conv_id, count(*) AS n_turns,
    string_agg(role || chr(10) || text || chr(10), '' ORDER BY turn NULLS FIRST, role, text) AS whole,
    coalesce(string_agg(text, '' ORDER BY turn NULLS FIRST, role, text) FILTER (role = 'assistant'), '') AS loss,
    sum({len(START) + len(MIDDLE) + len(STOP)} + length(role) + length(text)
      + len(regexp_extract_all(role || chr(0) || text, '\\\\|{_CONTROL_SQL}'))) AS chars
  FROM turns GROUP BY conv_id)
SELECT conv_id, CAST(n_turns AS BIGINT) AS n_turns, sha256(whole) AS turns_sha256, CAST(length(loss) AS BIGINT) AS loss_chars,
  sha256(loss) AS loss_sha256, CAST(chars AS BIGINT) AS formatted_chars FROM told
"""
