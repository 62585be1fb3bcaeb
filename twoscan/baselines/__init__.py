"""See the module files of this folder."""
