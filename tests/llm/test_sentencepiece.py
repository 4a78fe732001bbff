from __future__ import annotations

import random

import numpy as np
import sentencepiece
from sentencepiece import sentencepiece_model_pb2 as pb

from goldenrec.llm import sentencepiece_fst as sp


def ids(machine, text):
    return np.frombuffer(machine.encode(text), "<i4").tolist()


def texts():
    r = random.Random(4)
    alphabet = "abcdefghij etaoin  \n\t.,é漢🙂019AB()=" + sp.META
    return ["", " ", "   x", "Hello  world", "a" * 500, "naïve café\r\n"] + [" " * n for n in range(1, 50)] + ["".join(r.choice(alphabet) for _ in range(r.randint(0, 60))) for _ in range(500)] + [open(__file__).read()]


def test_ids_equal_the_library_for_the_merge_model():
    machine = sp.compiled(sp.model_bytes(sp.MODEL))
    library = sentencepiece.SentencePieceProcessor(model_file=sp.MODEL)
    for t in texts():
        assert ids(machine, t) == library.encode(t), t
        assert machine.decode(ids(machine, t)) == t.replace(sp.META, " ")


def scored(user=(), rule=None, fold=False):
    """The given model's pieces with made-up scores, as a unigram model."""
    proto = pb.ModelProto.FromString(sp.model_bytes(sp.MODEL))
    proto.trainer_spec.model_type = pb.TrainerSpec.UNIGRAM
    r = random.Random(2)
    for p in proto.pieces:
        if p.type == pb.ModelProto.SentencePiece.NORMAL:
            p.score = -r.uniform(1, 12)
    return with_extras(proto, user, rule, fold)


def with_extras(proto, user=(), rule=None, fold=False):
    known = {p.piece for p in proto.pieces}
    for u in user:
        if u not in known:
            proto.pieces.add(piece=u, score=0.0, type=pb.ModelProto.SentencePiece.USER_DEFINED)
    if rule:
        spec = pb.ModelProto.FromString(sentencepiece.SentencePieceNormalizer(rule_name=rule).serialized_model_proto()).normalizer_spec
        proto.normalizer_spec.precompiled_charsmap = spec.precompiled_charsmap
    proto.normalizer_spec.remove_extra_whitespaces = fold
    return proto.SerializeToString()


def same_or_as_light(model, samples):
    machine, library = sp.Transducer(model), sentencepiece.SentencePieceProcessor(model_proto=model)
    equal = 0
    for t in samples:
        mine, theirs = ids(machine, t), library.encode(t)
        equal += mine == theirs
        assert cost(machine, mine) <= cost(machine, theirs) + 1e-3, t
        assert machine.decode(mine) == machine.decoded(t), t
    assert equal >= 0.99 * len(samples)  # the library adds in single precision


def test_shortest_path_equals_the_library_for_a_scored_model():
    same_or_as_light(scored(), texts()[60:260])


ODD = ["ﬁne ①②  ｆｕｌｌ　ｗｉｄｔｈ", "Åström e\u0301té", "  two  blanks  ", "ｶﾞ ㌔ ½", "\u00a0x\u2003y", "tab\tand\nline", "<user> says <user>hi</user>", "a<us<user>er>"]


def test_normalisers_with_character_maps_equal_the_library():
    for rule in ("nfkc", "nmt_nfkc", "nfkc_cf"):
        for fold in (False, True):
            model = with_extras(pb.ModelProto.FromString(sp.model_bytes(sp.MODEL)), rule=rule, fold=fold)
            machine, library = sp.Transducer(model), sentencepiece.SentencePieceProcessor(model_proto=model)
            for t in [*ODD, *texts()[:80]]:
                assert machine.prefix + machine.normaliser(t) == library.normalize(t) or not machine.normaliser(t), (rule, fold, t)
                assert ids(machine, t) == library.encode(t), (rule, fold, t)
    same_or_as_light(scored(rule="nmt_nfkc", fold=True), [*ODD, *texts()[60:200]])


def test_user_defined_pieces_equal_the_library():
    user = ("<user>", "</user>", "AB(")
    model = with_extras(pb.ModelProto.FromString(sp.model_bytes(sp.MODEL)), user)
    machine, library = sp.Transducer(model), sentencepiece.SentencePieceProcessor(model_proto=model)
    for t in [*ODD, *texts()[50:250]]:
        assert ids(machine, t) == library.encode(t), t
    same_or_as_light(scored(user), [*ODD, *texts()[60:200]])


def test_the_path_is_the_lightest_of_all(spark):
    """Against all segmentations of short words, weights added up and the acceptor asked for every neighbour."""
    r = random.Random(3)
    for machine in (sp.compiled(sp.model_bytes(sp.MODEL)), sp.Transducer(scored())):
        def ways(text, before=None):
            if not text:
                yield 0.0, []
            for n in range(1, len(text) + 1):
                piece = machine.arcs.get(text[:n])
                if piece is not None and (before is None or not machine.merging or machine.may_follow(before, piece)):
                    for weight, rest in ways(text[n:], piece):
                        yield weight + machine.cost[piece], [piece, *rest]

        for _ in range(60):
            word = sp.META + "".join(r.choice("thequickbrn") for _ in range(r.randint(1, 8)))
            found = list(ways(word))
            path = machine.shortest_path(word)
            assert abs(sum(machine.cost[p] for p in path) - min(found)[0]) < 1e-6
            assert not machine.merging or [p for _, p in found] == [path]


def cost(machine, path):
    return sum(machine.cost.get(i, 0.0) for i in path)


def test_frames_encode_and_decode(spark):
    rows = [(1, "one two", "x"), (2, None, "y"), (3, "", None), (3, "", None), (None, "wörd " * 2000, "z")]
    docs = spark.createDataFrame(rows, "doc_id long, text string, token_ids string")
    out = sp.encode(docs, check=True)
    assert out.columns == ["doc_id", "token_ids", "_token_ids", "n_tokens", "round_trip"]
    got = out.collect()
    assert len(got) == 5 and all(r["round_trip"] for r in got)
    assert [r["n_tokens"] for r in got if r["doc_id"] in (2, 3)] == [0, 0, 0]
    back = sp.decode(out.select("doc_id", "_token_ids"), ids="_token_ids").collect()
    assert sorted((r["text"] for r in back), key=len) == sorted((t or "" for _, t, _ in rows), key=len)
    empty = sp.encode(docs.limit(0))
    assert empty.count() == 0
