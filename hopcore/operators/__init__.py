"""hopcore subpackage."""
