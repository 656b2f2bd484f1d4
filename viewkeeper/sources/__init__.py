"""Where rows come from and where views are kept."""
