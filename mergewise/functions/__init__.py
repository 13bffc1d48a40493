"""Part of mergewise."""
