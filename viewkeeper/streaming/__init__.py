"""Views kept from streams."""
