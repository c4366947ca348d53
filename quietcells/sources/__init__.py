"""Tables and stored releases."""
