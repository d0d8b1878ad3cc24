"""Relational and block operators on records, cells, frames and spectra."""
