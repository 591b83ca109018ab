"""How runs are laid out, stored and planned."""
