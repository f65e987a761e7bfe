"""Fits: lean EM and its variants, and the methods it is compared with."""
