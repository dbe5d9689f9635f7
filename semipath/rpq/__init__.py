from .automaton import Dfa, compile
from .product import conjunctive, evaluate, product, two_way
from .product import relation as product_relation

__all__ = ["Dfa", "compile", "conjunctive", "evaluate", "product", "product_relation", "two_way"]
