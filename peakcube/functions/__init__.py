"""Part of peakcube."""
