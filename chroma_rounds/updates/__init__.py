"""Update functions of the applications."""
