"""Part of tokenmesh."""
