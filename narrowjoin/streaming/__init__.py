"""Project-join queries with a stream among their atoms."""
