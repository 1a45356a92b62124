"""Rules written down by hand: stand-ins for the sets of a table's owner and of a cleaning expert."""

from __future__ import annotations

from .plans.validate import Candidate


def _parse(text: str) -> list[Candidate]:
    return [(tuple(sorted(lhs.split("+"))), rhs) for lhs, rhs in (r.split("->") for r in text.split())]


# The two rule sets of each relation.
OWNER = {
    "R1": "n_name->c_nationkey c_nationkey->n_name c_nationkey->n_regionkey n_regionkey->r_name c_nationkey->r_name r_name->n_name",
    "R2": "l_suppkey->s_name l_suppkey->s_nationkey s_nationkey->n_name n_name->r_name l_partkey->p_brand l_partkey->p_type",
    "R3": "o_custkey->c_name o_custkey->c_mktsegment order_month->order_quarter o_custkey->c_nationkey r_name->n_name",
    "R4": "p_partkey->p_name p_partkey->p_brand p_name->p_type",
    "R5": "event_date->event_dow user_id->event_type",
    "R6": "text_fp->lang text_fp->n_chars text_fp->source",
    "R7": "host->tld path_lang->html_lang",
    "R8": "turn->parity conv_id+turn->role",
}
EXPERT = {
    "R1": "c_custkey->c_mktsegment c_custkey->c_nationkey n_name->n_regionkey n_name->r_name r_name->n_regionkey c_nationkey->n_name c_mktsegment->r_name c_nationkey->c_mktsegment",
    "R2": "s_name->l_suppkey l_partkey->p_name l_suppkey->s_name l_returnflag->l_linestatus p_name->p_type",
    "R3": "c_nationkey->n_name n_name->r_name o_custkey->c_name o_orderpriority->o_orderstatus order_year+order_month->order_quarter",
    "R4": "p_brand->p_type p_partkey->p_retailprice p_retailprice->p_size",
    "R5": "k->event_type event_hour->event_dow",
    "R6": "n_chars->lang quality->toxic source->lang text_fp->lang",
    "R7": "html_lang->path_lang host->html_lang host->scheme",
    "R8": "turn->role role->parity conv_id->role",
}


def owner(relation: str) -> list[Candidate]:
    return _parse(OWNER[relation])


def expert(relation: str) -> list[Candidate]:
    return _parse(EXPERT[relation])
