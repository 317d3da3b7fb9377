"""Control documents: versioned JSON. A reader takes the highest version; a writer publishes the next one, which succeeds for one of several only."""

from __future__ import annotations

import json

from pyspark.sql import SparkSession

from .files import delete_path, list_names, publish_once, read_text


class ControlStore:
    def __init__(self, spark: SparkSession, root: str, keep: int = 8):
        self.spark, self.root, self.keep = spark, root.rstrip("/"), keep

    def _versions(self, name: str) -> list[int]:
        return sorted(int(x[:-5]) for x in list_names(self.spark, f"{self.root}/{name}") if x.endswith(".json"))

    def load(self, name: str) -> tuple[dict, int]:
        """The newest document and its version; {} and 0 before the first. A version that was pruned meanwhile is looked for again."""
        for _ in range(100):
            versions = self._versions(name)
            if not versions:
                return {}, 0
            text = read_text(self.spark, f"{self.root}/{name}/{versions[-1]:09d}.json")
            if text is not None:
                return json.loads(text), versions[-1]
        raise RuntimeError(f"{name}: documents vanish faster than they can be read")

    def get(self, name: str) -> dict:
        return self.load(name)[0]

    def put(self, name: str, document: dict, expect: int | None = None) -> int:
        """Publish the next version; `expect` is the version that the change is based on."""
        versions = self._versions(name)
        now = versions[-1] if versions else 0
        if expect is not None and expect != now or not publish_once(self.spark, f"{self.root}/{name}/{now + 1:09d}.json", json.dumps(document)):
            raise RuntimeError(f"{name}: another writer was first")
        for old in versions[: -self.keep]:
            delete_path(self.spark, f"{self.root}/{name}/{old:09d}.json")
        return now + 1

    def update(self, name: str, **fields) -> int:  # noqa: ANN003
        """Change some fields of the newest document; fails if another writer comes between."""
        document, version = self.load(name)
        return self.put(name, document | fields, version)

    def register(self, view: str, spec, root: str) -> None:  # noqa: ANN001
        """View, its relations and where its delta is."""
        self.update(view, positions=list(spec.positions), on=list(spec.on), where=spec.where, select=spec.select, root=root)

    def set_hwm(self, view: str, hwm: int) -> None:
        self.update(view, hwm=hwm)

    def pause(self, view: str, process: str) -> None:
        """Flags have a document of their own, so that setting one does not collide with the process that it stops."""
        self.update(f"{view}.flags", **{process: True})

    def resume(self, view: str, process: str) -> None:
        self.update(f"{view}.flags", **{process: False})

    def paused(self, view: str, process: str) -> bool:
        return bool(self.get(f"{view}.flags").get(process))
