"""Equi-joins over sparse arrays that are cut into chunks and filled unevenly, as DataFrame plans."""
