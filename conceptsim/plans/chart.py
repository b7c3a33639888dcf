"""Chart data and files: at most k rows reach the driver."""

from __future__ import annotations

import html
from dataclasses import dataclass
from pathlib import Path

from pyspark.sql import DataFrame

MAX_BARS = 1000


@dataclass
class ChartData:
    """Rows (name, value) and a title."""

    rows: DataFrame
    title: str

    def points(self) -> list[tuple[str, float]]:
        got = [(r.name, float(r.value or 0)) for r in self.rows.limit(MAX_BARS + 1).collect()]
        if len(got) > MAX_BARS:
            raise ValueError("too many bars for a chart")
        return got

    def text(self, width: int = 40) -> str:
        points = self.points()
        top = max([v for _, v in points] + [1e-12])
        pad = max([len(n) for n, _ in points] + [0])
        return "\n".join([self.title, *(f"{n:<{pad}} {'#' * round(width * max(v, 0) / top)} {v:.4f}" for n, v in points)])

    def data_file(self) -> str:
        return "".join(f'"{n}"\t{v:.6f}\n' for n, v in self.points())

    def script(self, data: str) -> str:
        """A script for a plotting program that draws bars from a two-column file."""
        return f'set title "{self.title}"\nset style data histograms\nset style fill solid\nset yrange [0:*]\nset xtics rotate by -45\nplot "{data}" using 2:xtic(1) notitle\n'

    def svg(self) -> str:
        points = self.points()
        top = max([v for _, v in points] + [1e-12])
        bars = "".join(f'<text x="0" y="{24 * i + 38}">{html.escape(n)}</text><rect x="260" y="{24 * i + 24}" width="{300 * max(v, 0) / top:.1f}" height="18" fill="#456"/><text x="{270 + 300 * max(v, 0) / top:.1f}" y="{24 * i + 38}">{v:.4f}</text>' for i, (n, v) in enumerate(points))
        return f'<svg xmlns="http://www.w3.org/2000/svg" width="680" height="{24 * len(points) + 40}" font-size="13" font-family="sans-serif"><text x="0" y="14">{html.escape(self.title)}</text>{bars}</svg>'

    def write(self, path: str) -> list[str]:
        """path.dat, path.plt, path.svg and path.txt on the driver."""
        base = Path(path)
        files = {base.with_suffix(".dat"): self.data_file(), base.with_suffix(".plt"): self.script(base.with_suffix(".dat").name), base.with_suffix(".svg"): self.svg(), base.with_suffix(".txt"): self.text()}
        for p, content in files.items():
            p.write_text(content)
        return [str(p) for p in files]
