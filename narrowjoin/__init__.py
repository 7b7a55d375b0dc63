"""Project-join queries with very many atoms, evaluated by the shape of the query so that intermediates stay narrow."""
